"""Splits counted once, and trigrams of sentence rows, against the same from one row per token."""

import os

import pytest

from affixlm.operators import acquire, affixes, decode
from affixlm.operators import lm as L
from affixlm.plans import queries as Q

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


def test_counted_as_tokens(spark, monkeypatch):
    c = Q.Corpus(spark, SF, "en", 1000)
    s, gold = Q.seed_state(c), c.gold()
    each, cut = s.split(c.sentences("dev")).cache(), s.sentences(c.sentences("dev")).cache()
    counted = decode.counted(cut).cache()
    same = lambda a, b: a.count() == b.count() > 0 and a.select(b.columns).exceptAll(b).count() == 0
    assert same(L.count(L.stream_of(cut)), L.count(L.stream(each)))
    assert same(acquire.frequent(counted, s.stems, 2), acquire.frequent(each, s.stems, 2)) and same(acquire.shares(counted), acquire.shares(each))
    table = affixes.from_seed(gold)
    assert same(acquire.harvest(counted, s.stems, gold, table, 2, 0.9, True), acquire.harvest(each, s.stems, gold, table, 2, 0.9, True))
    few = c.sentences("dev").limit(20).cache()
    want = s.sentences(few).select("h", "sent_no", "start", "words", "splits").cache()
    assert want.count() == 20
    monkeypatch.setattr(decode, "BROADCAST_BYTES", 10)
    assert same(s.sentences(few).select(want.columns), want)
