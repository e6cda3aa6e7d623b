"""Sentences of more than 2,000 words are one search in every decoder."""

import os

import pytest
from pyspark.sql import functions as F

from affixlm.operators import decode, joint, kernel
from affixlm.plans import queries as Q

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


def test_long_sentences_are_not_cut(spark):
    c = Q.Corpus(spark, SF, "en", 1000)
    s = Q.seed_state(c)
    words = [w for r in c.placed.orderBy("start").limit(400).collect() for w in r["words"]][:2500]
    assert len(words) == 2500
    sents = spark.createDataFrame([("en", "x", 0, 7, words)], "lang string, h string, sent_no int, start long, words array<string>")
    model = decode.Model(s.c3, s.weights, s.comps, tags=joint.tables(c.gold()))
    lattice, t = model.of("en")
    for n, pred in ((10, decode.beam(sents, model, 10)), (None, decode.beam(sents, model, None)), (None, decode.lattice_join(sents, s.c3, s.weights, s.comps))):
        score, path = kernel.decode(words, lattice, t, t.fraction, n)[0]
        got = pred.orderBy("tok_no").collect()
        assert [r["tok_no"] for r in got] == list(range(2500)) and [r["start"] for r in got] == list(range(7, 2507))
        assert all(abs(r["logp"] - score) < 1e-5 for r in got)
        assert n is None or [(r["stem"], r["prefixes"]) for r in got] == [(x[1], list(x[0])) for x in path]
    assert decode.joint(sents, model, 3).agg(F.count_distinct("logp")).first()[0] == 1
