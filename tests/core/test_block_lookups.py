"""Searches whose counts are looked up for blocks of words, against those with a model that is sent."""

import os
import random

import numpy as np
import pytest

from affixlm.operators import decode, joint, lockstep
from affixlm.operators.kernel import PAD, UNKNOWN, Lattice
from affixlm.plans import queries as Q

SF = "/root/testdata/sf0.001"
RUNS = {("p", "un"): [("un",), ("u", "n")], ("p", "u"): [("u",)], ("s", "ing"): [("ing",), ("i", "ng")], ("s", "ings"): [("ing", "s")], ("s", "s"): [("s",)]}
NAMES = [PAD, UNKNOWN, "do", "u", "un#", "u#", "n#", "+ing", "+i", "+ng", "+s"]


def plain(words, lattice):
    tails, wanted = {(PAD, PAD)}, set()
    for w in words:
        after = set()
        for c in lattice(w):
            for a, b in tails:
                for m in c[3]:
                    wanted.add((a, b, m))
                    a, b = b, m
                after.add((a, b))
        tails = after
    return wanted


@pytest.mark.parametrize("piece", [2000, 7])
def test_block_asks_once_for_what_its_sentences_need(piece, monkeypatch):
    monkeypatch.setattr(lockstep, "PIECE", piece)
    pick = random.Random(3)
    words = ["undoing", "do", "doings", "unsings", "u", "s", "uning", "xyz", "undo"]
    sents = [[pick.choice(words) for _ in range(pick.choice((1, 2, 5, 40)))] for _ in range(20)]
    lattice = Lattice(RUNS, {"do", "u"})
    want = set().union(*(plain(s, lattice) for s in sents))
    search = lockstep.Asking(lattice, {x: i for i, x in enumerate(NAMES)})
    v = len(NAMES)
    for copies in (1, 30, 30):  # the last time with all classes known
        many = sents * copies
        got = search.asked(words, np.array([words.index(w) for s in many for w in s]), np.array([len(s) for s in many])).tolist()
        got = [(NAMES[k // v // v], NAMES[k // v % v], NAMES[k % v]) for k in got]
        assert len(got) == len(set(got)) and want <= set(got) and (piece < 40 or want == set(got))


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
@pytest.mark.parametrize("names", [decode.NAMES, 10])
def test_looked_up_as_sent(spark, names, monkeypatch):
    monkeypatch.setattr(decode, "NAMES", names)
    monkeypatch.setattr(decode, "BLOCK", 700)
    c = Q.Corpus(spark, SF, None, 1000)
    s = Q.seed_state(c)
    sents = c.sentences("dev").select("lang", "h", "sent_no", "start", "words")
    odd = spark.createDataFrame([("en", "odd", 0, 5, []), ("xx", "odd", 1, 5, ["no", "model"]), ("en", "odd", 2, 9, ["undoing", "x"])], sents.schema)
    sents = sents.unionByName(odd).repartition(3).cache()  # blocks lie in several tasks
    tags = joint.tables(c.gold())
    for want, got in ((decode.beam(sents, s.model(), None), decode.lattice_join(sents, s.c3, s.weights, s.comps)), (decode.beam(sents, s.model(), 10), decode.lattice_join(sents, s.c3, s.weights, s.comps, 10)),
                      (decode.joint(sents.where("lang <> 'xx'").limit(30), decode.Model(s.c3, s.weights, s.comps, tags=tags), 3), decode.lattice_join(sents.where("lang <> 'xx'").limit(30), s.c3, s.weights, s.comps, 3, tags=tags))):
        a, b = ({(r.lang, r.h, r.sent_no, r.tok_no): r for r in df.collect()} for df in (want, got))
        assert a.keys() == b.keys() and len(a) > 30
        assert all(x.asDict() | {"logp": 0} == b[k].asDict() | {"logp": 0} and abs(x.logp - b[k].logp) < 1e-6 for k, x in a.items())
