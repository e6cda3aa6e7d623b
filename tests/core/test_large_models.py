"""Models as arrays against Python tables, and their weights against Spark's."""

import random

import pytest

from affixlm.operators import decode, lm
from affixlm.operators.kernel import PAD, UNKNOWN, Lattice, Trigrams
from affixlm.operators.lockstep import Counts, Lockstep

COLUMNS = "lang string, a string, b string, m string, n long"


def rows(lang, k):
    pick = random.Random(k)
    names = [PAD, UNKNOWN, "do", "go", "un#", "+ing", "+s", *(f"w{i}" for i in range(20))]
    found = {(pick.choice(names), pick.choice(names), pick.choice(names[1:])): pick.randint(1, 30) for _ in range(400)}
    return [(lang, *abm, n) for abm, n in found.items()]


def test_weights_as_spark(spark):
    c3 = spark.createDataFrame([*rows("en", 1), *rows("de", 2), ("xx", "<s>", "<s>", "a", 1)], COLUMNS)
    assert {tuple(r) for r in decode.weights(c3).collect()} == {tuple(r) for r in lm.leave_one_out(c3).select("lang", "l1", "l2", "l3").collect()}


@pytest.mark.parametrize("weights", [(0.2, 0.3, 0.5), (0.0, 0.0, 1.0)])
def test_arrays_as_tables(spark, weights):
    own = rows("en", 3)
    t, c = Trigrams([r[1:] for r in own], weights), Counts(*lm.arrays(spark.createDataFrame(own, COLUMNS))["en"], weights)
    assert c.vocabulary == t.vocabulary and c.total == t.total
    names = [PAD, UNKNOWN, "do", "go", "un#", "+ing", "w3", "nowhere"]
    for a in names:
        for b in names:
            assert all(abs(c(a, b, m) - t(a, b, m)) < 1e-9 for m in names)
    runs = {("p", "un"): [("un",)], ("s", "ing"): [("ing",)], ("s", "er"): [("er",)]}
    one, two = (Lockstep(Lattice(runs, t.vocabulary), x).score for x in (t, c))
    assert set(one.number) - set(two.number) <= {PAD, UNKNOWN} and "+er" in two.number
    ask = [(a, b, m) for a in names[:-1] for b in names[:-1] for m in (*names[2:-1], "+er")]
    import numpy as np

    got = [x(*(np.array([x.number[k[i]] for k in ask]) for i in range(3))) for x in (one, two)]
    assert np.allclose(*got, atol=1e-9)


def test_growth_model_is_small_enough():
    assert decode.ROW_BYTES * 2_000_000 < decode.BROADCAST_BYTES  # as Python tables of 640 bytes a trigram, growth over 0.1 GB went by the shuffle join
