"""Growth counts where it splits, and a grid makes the state of each seed size once."""

import os

import pytest
from pyspark.sql import functions as F

from affixlm.operators import bootstrap, decode
from affixlm.operators import lm as L
from affixlm.plans import queries as Q
from affixlm.plans import workloads as W

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


@pytest.mark.parametrize("limits", [(), (("MOST_KEYS", 50),), (("BROADCAST_BYTES", 10), ("BLOCK", 500))])
def test_tallied_as_sentences(spark, limits, monkeypatch):
    c = Q.Corpus(spark, SF, None, 1000)
    s, sents = Q.seed_state(c), c.sentences("dev")
    cut = s.sentences(sents).cache()
    splits, raw = decode.counted(cut).cache(), L.count(L.stream_of(cut)).cache()
    assert splits.count() > 100 and raw.count() > 100
    for name, value in limits:
        monkeypatch.setattr(decode, name, value)
    for got, want in zip(decode.tallied(sents, s.c3, s.weights, s.comps), (splits, raw), strict=True):
        assert got.count() == want.count() and got.select(want.columns).exceptAll(want).count() == 0


def test_grid_makes_each_state_once(spark, monkeypatch):
    made, seed = [], bootstrap.seed
    monkeypatch.setattr(bootstrap, "seed", lambda gold, cfg, extra=None: made.append(cfg.seed) or seed(gold, cfg, extra))
    rows = W.system_errors(spark, SF, seeds=(1000, 1500), grow={"parts": 1, "threshold": 2})
    assert sorted(made) == [1000, 1500] and [(r[1], r[2]) for r in rows] == [(k, x) for k in (1000, 1500) for x in W.SYSTEMS]
    c = Q.Corpus(spark, SF, "en", 1000)
    for (_, _, system, wer, _, _), filtered in zip(rows[1:3], (False, True), strict=True):
        assert wer == Q.compared_beam(c, filtered=filtered).agg(F.round(100 * F.sum("wrong") / F.count("*"), 6).alias("w")).first()["w"]
