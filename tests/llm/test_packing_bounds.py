"""Bucket bounds of lengths over 256 against all choices of bounds."""

import itertools

from affixlm.llm import packing


def test_long_bounds_are_optimal_and_real(spark):
    lengths = [257, 259, 301, 1001, 1003, 1009, 5003, 5011, 19_997] * 3 + [301] * 20
    got = packing.choose_bounds(spark.createDataFrame([(n,) for n in lengths], "n long"), 4)
    padding = lambda bounds: sum(min(b for b in bounds if b >= n) - n for n in lengths)
    top = max(lengths)
    assert set(got) <= set(lengths) and padding(got) == min(padding((*x, top)) for x in itertools.combinations(sorted(set(lengths) - {top}), 3))
