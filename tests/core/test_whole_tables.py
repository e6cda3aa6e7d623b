"""Decoders, acquisition and grids over whole tables, on the smallest ones."""

import os

import pytest
from pyspark.sql import functions as F

from affixlm.plans import queries as Q
from affixlm.plans import workloads as W

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


@pytest.mark.parametrize("name", ["decode_beam", "decode_exact_all", "decode_lattice", "decode_joint"])
def test_decoders_meet_every_word(spark, name):
    want = {r.lang: r.n for r in Q.Corpus(spark, SF, None).placed.groupBy("lang").agg(F.sum(F.size("words")).alias("n")).collect()}
    assert len(want) == 4 and {r.lang: r["count"] for r in Q.QUERIES[name](spark, SF).groupBy("lang").count().collect()} == want


def test_acquisition_meets_all_raw_words(spark):
    c = Q.Corpus(spark, SF, None, 1000)
    new, raw, _, known = Q._raw_all(spark, SF, 1000)
    sizes = {r.lang: r.n for r in Q.split.assign(c.placed, c.seed, 1).where("role = 'raw'").collect()}
    assert len(sizes) == 4 and {r.lang: r["count"] for r in raw.groupBy("lang").count().collect()} == sizes
    counts, stems = {}, {(r.lang, r.stem) for r in known.collect()}
    for r in raw.select("lang", "stem").collect():
        counts[r.lang, r.stem] = counts.get((r.lang, r.stem), 0) + 1
    want = {k: n for k, n in counts.items() if n > 10 and k not in stems}
    assert want and {(r.lang, r.stem): r.n for r in new.collect()} == want


def test_grid_has_all_cells(spark, monkeypatch):
    """Growth itself is tested in test_queries; here two rounds stand for it, of which the second has the lesser error."""
    given = []

    def rounds(placed, gold, cfg, top_seed):
        given.append((cfg.seed, cfg.parts, cfg.threshold, top_seed))
        c = Q.Corpus(spark, SF, "en", cfg.seed)
        return [{"round": 0, "wer": 2.0, "stems": 1}, {"round": 1, "wer": 1.0, "stems": 2}], [None, Q.seed_state(c)]

    monkeypatch.setattr(W.bootstrap, "run", rounds)
    cells = {(r[1], r[2]): r[3:] for r in W.system_errors(spark, SF, seeds=(1000, 110_000), grow=W.TEN)}
    assert set(cells) == {(k, s) for k in (1000, 110_000) for s in W.SYSTEMS} and given == [(1000, 10, 10, 1000)]
    assert all((v == (None, None, None)) == (k[0] == 110_000) for k, v in cells.items())
    assert cells[1000, "trigram+filter+stems"][0] == cells[1000, "trigram+filter"][0]


def test_correlation_meets_more_than_two_points(spark):
    rows = [("en", k, s, w, o, 1) for s, points in (("a", [(4.0, 3.0), (2.0, 2.0), (3.0, 1.0)]), ("b", [(1.0, 1.0), (None, None)])) for k, (w, o) in enumerate(points)]
    got = {r.system: r.pearson for r in W.correlations(spark.createDataFrame(rows, W.GRID)).collect()}
    assert got["a"] == 0.5 and set(got) == {"a", "b", "all"} and abs(got["all"]) < 1
