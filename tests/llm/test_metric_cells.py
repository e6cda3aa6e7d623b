"""Cells dealt in several rounds give the links of all pairs; doubles keep their precision."""

import itertools

import numpy as np
import pytest

from affixlm.llm import metric_join


@pytest.mark.parametrize("spread", [4, 1, 1000])
def test_cells_of_several_rounds(spark, monkeypatch, spread):
    rnd = np.random.default_rng(9)
    base = rnd.normal(size=(9, 6))
    rows = [(i, [float(x) for x in base[i % 9] + rnd.normal(size=6) * rnd.choice([0.02, 0.2, 0.7])], int(i % 7 == 0)) for i in range(500)]
    for name, value in (("CELL_ROWS", 6), ("MOST_PIVOTS", 4), ("SPLIT", 2), ("BLOCK", 16), ("SPREAD", spread)):
        monkeypatch.setattr(metric_join, name, value)
    x = np.array([r[1] for r in rows])
    x /= np.sqrt((x * x).sum(axis=1, keepdims=True))
    near = {(i, j) for i, j in itertools.combinations(range(500), 2) if rows[i][2] == rows[j][2] and x[i] @ x[j] >= 0.98}
    comp = list(range(500))
    for _ in range(40):
        for i, j in near:
            comp[i] = comp[j] = min(comp[i], comp[j])
    links = np.bincount(np.array(list(near)).ravel(), minlength=500)
    vectors = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").repartition(3)
    got = {r.vec_id: (r.n_links, r.component_id) for r in metric_join.near_duplicates(vectors).collect()}
    assert got == {i: (links[i], comp[i]) for i in range(500)}


def test_doubles_are_not_rounded(spark):
    angle = np.arccos(0.98)
    rows = [(1, [1.0, 0.0], 1), (2, [float(np.cos(angle * (1 - 1e-9))), float(np.sin(angle * (1 - 1e-9)))], 1), (3, [float(np.cos(angle * (1 + 1e-9))), float(-np.sin(angle * (1 + 1e-9)))], 1)]
    got = {r.vec_id: (r.n_links, r.component_id) for r in metric_join.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()}
    assert got == {1: (1, 1), 2: (1, 1), 3: (0, 3)}
