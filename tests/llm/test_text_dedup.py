"""MinHash near-duplicates and substring deduplication against brute force."""

import hashlib
import random
import re

import pytest

from affixlm.llm import minhash, recompress

WORD = re.compile("[^\x20\x09-\x0d]+")


def brute_near(rows):
    sets = {}
    for i, t in rows:
        w = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    comp = {i: i for i in sets}

    def find(x):
        while comp[x] != x:
            x = comp[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                comp[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i), find(i) == i) for i in ids}


def brute_repeats(rows):
    first = {}
    words = {i: WORD.findall(t or "") for i, t in rows}
    for i in sorted(words):
        for k in range(len(words[i]) - 49):
            first.setdefault(tuple(words[i][k : k + 50]), i)
    out = {}
    for i, w in words.items():
        gone = set()
        for k in range(len(w) - 49):
            if first[tuple(w[k : k + 50])] < i:
                gone.update(range(k, k + 50))
        out[i] = (len(w), len(gone), hashlib.sha256(" ".join(x for k, x in enumerate(w) if k not in gone).encode()).hexdigest())
    return out


def corpus(seed, n=220):
    rnd = random.Random(seed)
    vocab = [rnd.choice("abcdé") * rnd.randint(1, 3) + str(rnd.randint(0, 60)) for _ in range(400)]
    text = lambda k: "".join(rnd.choice(vocab) + rnd.choice([" ", " ", "\n", "\t ", "  "]) for _ in range(k))
    passages = [text(rnd.randint(45, 120)) for _ in range(6)]
    rows = [(0, None), (1, ""), (2, " \n\t"), (3, "one"), (4, "One"), (5, "a " * 400), (6, "b a " * 90), (7, "a " * 130), (8, text(6000))]
    base = text(150).split(" ")
    for i in range(9, n):
        kind = rnd.random()
        if kind < 0.3:
            w = list(base)
            for _ in range(rnd.randint(0, 5)):
                w[rnd.randrange(len(w))] = rnd.choice(vocab)
            t = " ".join(w)
        elif kind < 0.45:
            t = rnd.choice(rows[3:])[1] or ""
        elif kind < 0.7:
            t = text(rnd.randint(0, 70)) + rnd.choice(passages) + " " + text(rnd.randint(0, 60)) + (rnd.choice(passages) if rnd.random() < 0.4 else "")
        else:
            t = text(rnd.randint(0, 90))
        rows.append((i, t))
    rnd.shuffle(rows)
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_near_duplicates_equal_brute_force(spark, seed):
    rows = corpus(seed)
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(5)).collect()}
    assert got == brute_near(rows)


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_repeats_equal_brute_force(spark, seed):
    rows = corpus(seed)
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    want = brute_repeats(rows)
    assert {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in recompress.digest(docs).collect()} == want
    left = {r.doc_id: r.text for r in recompress.remove_repeats(docs).collect()}
    assert set(left) == {i for i, x in want.items() if not (x[0] and x[0] == x[1])}
    assert all(hashlib.sha256(" ".join(WORD.findall(t or "")).encode()).hexdigest() == want[i][2] for i, t in left.items())


def test_empty_null_and_clashing_columns(spark):
    schema = "doc_id long, text string, id long, key string, name string, rep long, spans string"
    empty = spark.createDataFrame([], schema)
    assert minhash.near_duplicates(empty).count() == 0 and recompress.digest(empty).count() == 0 and recompress.remove_repeats(empty).count() == 0
    same = " ".join(f"w{i}" for i in range(60))
    rows = [(None, same, 1, "k", "n", 2, "s"), (4, same, 1, "k", "n", 2, "s"), (4, same, 1, "k", "n", 2, "s"), (9, same, 1, "k", "n", 2, "s"), (10, None, None, None, None, None, None)]
    docs = spark.createDataFrame(rows, schema)
    got = sorted(minhash.near_duplicates(docs).collect(), key=str)
    assert [(r.doc_id, r.component_id, r.kept) for r in got] == [(10, 10, True), (4, 4, True), (4, 4, True), (9, 4, False), (None, None, True)]
    assert sorted((str(r.doc_id), r.n_removed) for r in recompress.digest(docs).collect()) == [("10", 0), ("4", 0), ("4", 0), ("9", 60), ("None", 0)]
    assert [sorted(r.asDict()) for r in recompress.remove_repeats(docs).collect()] == [sorted(docs.columns)] * 4
