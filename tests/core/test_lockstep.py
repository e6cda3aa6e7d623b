"""The search over many sentences at once against the one over each, and places made with one shuffle of the texts against `positions`."""

import os
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from affixlm.operators import decode, lockstep, split
from affixlm.operators import gold as G
from affixlm.operators import text as T
from affixlm.operators.kernel import Lattice, Trigrams
from affixlm.operators.kernel import decode as one
from affixlm.plans import queries as Q

SF = "/root/testdata/sf0.001"
ROWS = [("<s>", "<s>", "un#", 2), ("<s>", "un#", "do", 2), ("un#", "do", "+ing", 1), ("do", "+ing", "do", 2), ("<s>", "<s>", "do", 3), ("<s>", "do", "<unk>", 1), ("do", "<unk>", "+ing", 1), ("<s>", "<s>", "<unk>", 1), ("+ing", "+s", "do", 1)]
RUNS = {("p", "un"): [("un",), ("u", "n")], ("p", "u"): [("u",)], ("s", "ing"): [("ing",), ("i", "ng")], ("s", "ings"): [("ing", "s")], ("s", "s"): [("s",)]}


@pytest.mark.parametrize("beam", [1, 2, 3, 10, None])
@pytest.mark.parametrize("weights", [(0.2, 0.3, 0.5), (0.0, 0.0, 1.0)])
def test_together_as_each_alone(beam, weights, monkeypatch):
    pick = random.Random(7)
    words = ["undoing", "do", "doings", "unsings", "u", "s", "uning", "xyz", "undo"]
    sents = [[pick.choice(words) for _ in range(pick.choice((1, 1, 2, 5, 9, 40)))] for _ in range(200)] + [[pick.choice(words) for _ in range(900)]]
    t = Trigrams(ROWS, weights)
    lattice = Lattice(RUNS, t.vocabulary)
    for ways in (lockstep.WAYS, 5000):
        monkeypatch.setattr(lockstep, "WAYS", ways)
        search = lockstep.Lockstep(lattice, t)
        chosen, score = search.decode(words, np.array([words.index(w) for s in sents for w in s]), np.array([len(s) for s in sents]), beam)
        at = 0
        for s, got in zip(sents, score, strict=True):
            want, path = one(s, lattice, t, t.fraction, beam)[0]
            assert abs(got - want) <= 1e-6 + 1e-12 * abs(want)
            assert want < -1e8 or [search.candidates[k][:3] for k in chosen[at : at + len(s)]] == [c[:3] for c in path]  # impossible ones tie by the order of sums
            at += len(s)


def test_numbers_are_made_anew_when_full(monkeypatch):
    monkeypatch.setattr(lockstep, "TYPES", 2)
    t = Trigrams(ROWS, (0.2, 0.3, 0.5))
    search = lockstep.Lockstep(Lattice(RUNS, t.vocabulary), t)
    for words in (["undoing", "do", "x"], ["y", "do"], ["undo", "undoing", "y", "z"]):
        chosen, _ = search.decode(words, np.arange(len(words)), np.array([len(words)]), 10)
        assert ["".join((*c[0], c[1], *c[2])) for c in (search.candidates[k] for k in chosen)] == words


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_place_as_positions(spark, monkeypatch):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "lang", "text")
    odd = [(-1, "en", None), (-2, None, "a b"), (-3, "en", ""), (-4, "xx", "İstanbul ΑΣ.Α straße. 漢字!\n\n7"), *((900_000 + i, "en", "One text. Many copies") for i in range(130)), (900_007, "en", "One text. Many copies")]
    docs = docs.unionByName(spark.createDataFrame(odd, docs.schema))
    want = split.positions(T.sentence_arrays(T.dedup(docs)))
    monkeypatch.setattr(split, "MANY", 20)
    got = split.place(docs)
    assert got.count() == want.count() > 100 and got.exceptAll(want.select(got.columns)).count() == 0


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
@pytest.mark.parametrize("n", [10, None])
def test_rendered_as_split(spark, n):
    c = Q.Corpus(spark, SF, None, 1000)
    s = Q.seed_state(c)
    want = s.split(c.sentences("dev"), n).select("lang", "h", "sent_no", "start", "word", G.render().alias("split"), F.round("logp", 6).alias("logp"))
    got = decode.rendered(c.sentences("dev"), s.c3, s.weights, s.comps, n).withColumn("logp", F.round("logp", 6))
    assert got.columns == want.columns and got.count() == want.count() > 0 and got.exceptAll(want).count() == 0
