"""Near-duplicates at other similarities than op9's: pairs that lie exactly at the threshold, and random texts against brute force."""

import random

import pytest

from affixlm.llm import minhash

from test_text_dedup import WORD, corpus


def pairs(words, n, seed):
    """n pairs of texts of so many words that differ in one word in the middle, five shingles."""
    rnd = random.Random(seed)
    out = []
    for i in range(n):
        w = [f"w{rnd.randrange(10**9)}" for _ in range(words)]
        out += [(2 * i, " ".join(w)), (2 * i + 1, " ".join([*w[: words // 2], "x", *w[words // 2 + 1 :]]))]
    return out


def brute_at(rows, over, under):
    """id to (size, component, kept) with links at over * |x & y| >= under * |x | y|."""
    sets = {}
    for i, t in rows:
        w = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    comp = {i: i for i in sets}
    for a in sorted(sets):
        for b in sorted(sets):
            if a < b and sets[a] and sets[b] and comp[a] != comp[b] and over * len(sets[a] & sets[b]) >= under * len(sets[a] | sets[b]):
                keep, gone = sorted((comp[a], comp[b]))
                comp = {i: keep if c == gone else c for i, c in comp.items()}
    return {i: (len(s), comp[i], comp[i] == i) for i, s in sets.items()}


@pytest.mark.parametrize("under, words", [(80, 49), (60, 24)])  # 40 shingles of 50 in common; 15 of 25
def test_pairs_at_the_threshold_link(spark, under, words):
    rows = pairs(words, 3000, under)
    assert brute_at(rows[:2], 100, under)[1][1] == 0 and brute_at(rows[:2], 100, under + 1)[1][1] == 1
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(8)
    assert minhash.near_duplicates(docs, under=under).where("kept").count() == 3000
    assert minhash.near_duplicates(docs.where("doc_id < 1000"), under=under + 1).where("kept").count() == 1000


@pytest.mark.parametrize("under", [60, 80])
def test_other_thresholds_equal_brute_force(spark, under):
    rows = corpus(under)
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(5), under=under).collect()}
    assert got == brute_at(rows, 100, under)


def test_bounds_follow_the_similarity(spark):
    assert minhash.banding(100, 85) == (48, 8)
    for under in (5, 30, 50, 60, 70, 80, 85, 90, 99):
        bands, rows = minhash.banding(100, under)
        assert bands * rows <= minhash.WIDTH and (1 - (under / 100) ** rows) ** bands <= minhash.MISS_BANDS
    least = [minhash.sketch_least(100, u) for u in (60, 70, 80, 85, 90, 100)]
    assert least == sorted(least) and least[-1] == minhash.WIDTH and least[2] <= 291 and least[3] <= 309
    docs = spark.createDataFrame([(1, "a b c d e f")], "doc_id long, text string")
    for wrong in ({"under": 1}, {"under": 0}, {"under": 101}, {"under": 60, "bands": 48, "rows": 8}, {"bands": 48}):
        with pytest.raises(ValueError):
            minhash.near_duplicates(docs, **wrong)
    assert minhash.near_duplicates(docs, bands=64, rows=8).count() == 1
