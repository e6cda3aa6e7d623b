"""Worked examples: the splits of one word, filters, likelihoods, stop rule, and the kernel against brute force."""

import itertools
import math
import random

import pytest
from pyspark.sql import functions as F

from affixlm.operators import acquire, affixes, bootstrap, kernel, relops
from affixlm.operators import gold as G

GOLD = "lang string, h string, sent_no int, tok_no int, word string, prefixes array<string>, stem string, suffixes array<string>"


def gold_rows(spark, splits):
    rows = []
    for i, s in enumerate(splits):
        m = s.split(" ")
        p, x = [a[:-1] for a in m if a.endswith("#")], [a[1:] for a in m if a.startswith("+")]
        stem = next(a for a in m if not a.endswith("#") and not a.startswith("+"))
        rows.append(("xx", "d", 0, i, "".join(p) + stem + "".join(x), p, stem, x))
    return spark.createDataFrame(rows, GOLD)


def test_twelve_splits_of_the_worked_word(spark):
    table = spark.createDataFrame([("xx", s, a) for s, a in (("p", "w"), ("p", "wA"), ("s", "A"), ("s", "hA"))], "lang string, side string, surface string")
    seed = gold_rows(spark, ["w# A# ktb", "w# qAl", "ktb +hA", "ktb +A"])
    word = spark.createDataFrame([("xx", "wAkrrhA")], "lang string, word string")
    comps = affixes.compositions(table)
    raw = {r.s for r in affixes.candidates(word, comps).select(G.render().alias("s")).collect()}
    kept = {r.s for r in affixes.candidates(word, affixes.sequence_filter(comps, seed)).select(G.render().alias("s")).collect()}
    heads, tails = {"": "wAkrrhA", "w# ": "AkrrhA", "wA# ": "krrhA", "w# A# ": "krrhA"}, (("", 0), (" +A", 1), (" +hA", 2))
    want = {h + (x[: len(x) - n] if n else x) + t for h, x in heads.items() for t, n in tails}
    assert len(raw) == 16 and kept == want and len(kept) == 12
    runs = {}
    for r in affixes.sequence_filter(comps, seed).collect():
        runs.setdefault((r.side, r.surface), []).append(tuple(r.pieces))
    assert {" ".join(c[5]) for c in kernel.Lattice(runs, set())("wAkrrhA")} == want


def test_unattested_prefix_pair_goes(spark):
    table = spark.createDataFrame([("xx", "p", "Al")], "lang string, side string, surface string")
    comps = affixes.compositions(table)
    assert comps.count() == 2
    assert [r.pieces for r in affixes.sequence_filter(comps, gold_rows(spark, ["Al# ktb"])).collect()] == [["Al"]]
    assert affixes.compositions(table, "none").count() == 1 and affixes.compositions(table, "table").count() == 1


def test_printed_scores_rank(spark):
    # The printed scores of the worked word.
    scores = [2.6071e-05, 1.36561e-06, 9.45933e-07, 2.72648e-06, 5.64843e-07, 4.52229e-05, 7.58256e-10, 5.09988e-11, 1.91774e-08, 7.69038e-07, 1.82663e-07, 0.000944511]
    rows = spark.createDataFrame([("w", f"S{i}", s) for i, s in enumerate(scores, 1)], "word string, id string, score double")
    got = [r.id for r in relops.topk(rows, ["word"], 12, [F.desc("score")]).orderBy("rank").collect()]
    assert got == "S12 S6 S1 S4 S2 S3 S10 S5 S11 S9 S8 S7".split() or got == "S12 S6 S1 S4 S2 S3 S10 S5 S11 S9 S7 S8".split()


def test_likelihoods(spark):
    g = gold_rows(spark, ["pa# x", "pa# y", "qa# x", "qay", "ray", "raz", "pa# z", "x", "y", "z"])
    table = spark.createDataFrame([("xx", "p", a) for a in ("pa", "qa", "ra", "zz")], "lang string, side string, surface string")
    got = {r.surface: r.score for r in acquire.likelihood(g, table, "p").collect()}
    assert got == {"pa": 1.0, "qa": 0.5, "ra": 0.0, "zz": None}


def test_thresholds_and_shares(spark):
    splits = gold_rows(spark, ["ten"] * 10 + ["eleven"] * 11)
    none = spark.createDataFrame([], "lang string, stem string")
    assert [r.stem for r in acquire.frequent(splits, none, 10).collect()] == ["eleven"]
    seed = gold_rows(spark, ["old +A"] * 3 + ["old"] * 3)
    cand = gold_rows(spark, ["bad +A"] * 8 + ["bad"] * 2 + ["good +A"] * 6 + ["good"] * 4 + ["odd +m"] * 3)
    stems = spark.createDataFrame([("xx", s, 10) for s in ("bad", "good", "odd")], "lang string, stem string, n long")
    assert sorted(r.stem for r in acquire.context_share(stems, cand, acquire.caps(seed)).collect()) == ["good", "odd"]
    assert sorted(r.stem for r in acquire.context_unseen(stems, cand, seed).collect()) == ["bad", "good"]
    ps = acquire.pair_likelihood(seed, affixes.from_seed(seed))
    kept = acquire.likelihood_filter(stems, acquire.likelihood(seed, affixes.from_seed(seed), "p"), acquire.likelihood(seed, affixes.from_seed(seed), "s"), ps, 0.5)
    assert kept.count() == 3  # no candidate ends in A


def test_stop_rule(spark):
    r = spark.createDataFrame([(0, 5.0), (1, 4.2), (2, 4.0), (3, 4.0), (4, 3.9)], "round int, error double")
    assert bootstrap.select(r).first()["round"] == 2 and bootstrap.select(r, "argmin").first()["round"] == 4


@pytest.mark.parametrize("seed", range(5))
def test_search_equals_brute_force(seed):
    rnd = random.Random(seed)
    words = ["".join(rnd.choice("ab") for _ in range(rnd.randint(1, 5))) for _ in range(30)]
    rows = {}
    for _ in range(60):
        k = tuple(rnd.choice(["<s>", "a#", "+b", "ab", "ba", "<unk>"]) for _ in range(3))
        if k[2] != "<s>":
            rows[k] = rnd.randint(1, 9)
    t = kernel.Trigrams([(*k, n) for k, n in rows.items()], (0.2, 0.3, 0.5))
    for a, b in {k[:2] for k in rows}:
        assert abs(sum(math.exp(t(a, b, m)) for m in t.c1) - 1) < 1e-9
    lattice = kernel.Lattice({("p", "a"): [("a",)], ("s", "b"): [("b",)], ("p", "ab"): [("ab",), ("a", "b")]}, t.vocabulary)
    sent = words[:4]
    best = max(itertools.product(*map(lattice, sent)), key=lambda path: score(path, t))
    exact = kernel.decode(sent, lattice, t, t.fraction, None)[0]
    assert abs(exact[0] - score(best, t)) < 1e-9
    assert abs(kernel.decode(sent, lattice, t, t.fraction, 10_000, False)[0][0] - exact[0]) < 1e-9
    assert kernel.decode(sent, lattice, t, t.fraction, 1)[0][0] <= exact[0] + 1e-9
    assert all("".join(c[0]) + c[1] + "".join(c[2]) == w for w in words for c in lattice(w))


def score(path, t):
    total, a, b = 0.0, "<s>", "<s>"
    for c in path:
        total += 0.0 if c[4] else t.fraction
        for m in c[3]:
            total += t(a, b, m)
            a, b = b, m
    return total


def test_decoders_do_not_know_the_rule():
    import inspect

    from affixlm.operators import decode

    for module in (affixes, decode, acquire, kernel):
        text = inspect.getsource(module)
        assert "PREFIXES" not in text and "SUFFIXES" not in text
