"""Growth on packed counts against the same as rows, and searches that look packed counts up against those with a model that is sent."""

import os

import pytest

from affixlm.operators import bootstrap, decode, packed
from affixlm.operators import lm as L
from affixlm.plans import queries as Q

SF = "/root/testdata/sf0.001"


def same(a, b):
    return a.count() == b.count() > 0 and a.select(b.columns).exceptAll(b).count() == 0


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_packed_as_rows(spark, monkeypatch):
    monkeypatch.setattr(packed, "PART_KEYS", 1500)
    c = Q.Corpus(spark, SF, None, 1000)
    s, cfg = Q.seed_state(c), bootstrap.Config(threshold=1, seed_weight=2)
    known, parts = bootstrap.lasting(c.gold(), s), [c.sentences("dev"), c.sentences("test")]
    one = bootstrap.grow(s, parts[0], c.gold(), cfg, None, known)
    got = bootstrap.grow(one, parts[1], c.gold(), cfg, None, known, True)
    assert got.coded and got.coded.table.count() > 4 and got.coded.size == got.c3.count()
    assert same(got.weights, L.leave_one_out(got.c3.where("a <> '<unk>' AND b <> '<unk>' AND m <> '<unk>'")))
    monkeypatch.setattr(bootstrap, "SMALL_STEMS", 0)
    want = bootstrap.grow(one, parts[1], c.gold(), cfg, None, known, True)
    assert want.coded is None and same(got.c3, want.c3) and same(got.stems, want.stems) and same(got.weights, want.weights)

    monkeypatch.setattr(decode, "BLOCK", 700)
    sents = c.sentences("dev").select("lang", "h", "sent_no", "start", "words")
    odd = spark.createDataFrame([("en", "odd", 0, 5, []), ("xx", "odd", 1, 5, ["no", "model"]), ("en", "odd", 2, 9, ["undoing", "x"])], sents.schema)
    sents = sents.unionByName(odd).repartition(3).cache()  # blocks lie in several tasks
    for n in (None, 10):
        a, b = ({(r.lang, r.h, r.sent_no, r.tok_no): r for r in df.collect()} for df in (got.split(sents, n), decode.lattice_join(sents, got.coded, got.weights, got.comps, n)))
        assert a.keys() == b.keys() and len(a) > 30
        assert all(x.asDict() | {"logp": 0} == b[k].asDict() | {"logp": 0} and abs(x.logp - b[k].logp) < 1e-6 for k, x in a.items())


def test_keyed_counts():
    import numpy as np

    from affixlm.operators.lockstep import Counts

    names, rows = ["<s>", "<unk>", "do", "+ing", "un#"], [(0, 0, 2, 5), (0, 2, 3, 4), (2, 3, 4, 2), (3, 4, 2, 2), (0, 0, 4, 3), (0, 4, 1, 3)]
    a, b, m, n = (np.array(x) for x in zip(*rows, strict=True))
    keys = a << 2 * packed.BITS | b << packed.BITS | m
    order = np.argsort(keys)
    one, two = Counts(names, a, b, m, n, (0.2, 0.3, 0.5)), Counts.keyed(names, keys[order], n[order].astype(np.int32), (0.2, 0.3, 0.5))
    assert one.vocabulary == two.vocabulary and (one.total, one.types) == (two.total, two.types)
    asks = [(x, y, z) for x in names for y in names for z in [*names[1:], "nowhere"]]
    assert all(abs(one(*k) - two.extended(["+er"])(*k)) < 1e-12 and one(*k) == two(*k) for k in asks)
