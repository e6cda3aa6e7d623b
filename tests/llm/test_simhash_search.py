"""SimHash bits against votes counted one by one, and the block-table search against all pairs."""

import random
import re

import xxhash

from affixlm.llm import simhash


def _long(x, seed=42):
    return xxhash.xxh64_intdigest((x & (2**64 - 1)).to_bytes(8, "little"), seed)


def _folded(hashes, seed=42):
    for h in hashes:
        seed = _long(h, seed)
    return seed


def _brute(text):
    h = [xxhash.xxh64_intdigest(w.encode(), 42) for w in re.findall(r"[^\x20\x09-\x0D]+", text or "")]
    terms = [_folded(h[i : i + 5]) for i in range(len(h) - 4)] if len(h) >= 5 else [xxhash.xxh64_intdigest((5).to_bytes(4, "little"), _folded(h))] if h else []
    both = [(t, xxhash.xxh64_intdigest((1).to_bytes(4, "little"), _long(t))) for t in terms]
    return "".join(f"{sum((sum(t[k] >> i & 1 for t in both) * 2 > len(both)) << i for i in range(64)):016x}" for k in (0, 1))


def _texts():
    rnd = random.Random(5)
    words = [f"w{i}é" for i in range(400)]
    base = [" ".join(rnd.choices(words, k=rnd.choice([1, 3, 5, 40, 300]))) for _ in range(40)]
    near = [b + " tail" for b in base if len(b) > 800] + [b.replace("w1", "w2", 1) for b in base]
    return [None, "", " \n", *["same words in each of these rows"] * 30, *base, *near, *[""] * 20]


def test_bits_equal_votes(spark):
    docs = spark.createDataFrame(list(enumerate(_texts())), "doc_id long, text string").repartition(4)
    got = {r.doc_id: r.fingerprint for r in simhash.fingerprints(docs).collect()}
    assert got == {i: _brute(t) for i, t in enumerate(_texts())}
    edited = {r.doc_id: r for r in simhash.edited_fingerprints(docs).collect()}
    assert {i: r.fingerprint for i, r in edited.items()} == got
    texts = [t or "" for t in _texts()]
    for i, t in enumerate(texts):
        assert edited[i].edited_fingerprint == _brute(t[: len(t) - len(t) // 2] + texts[(i + 1) % len(texts)][: len(t) // 2])


def test_counts_equal_all_pairs(spark):
    docs = spark.createDataFrame(list(enumerate(_texts())), "doc_id long, text string").repartition(4)
    bits = {i: int(_brute(t), 16) for i, t in enumerate(_texts())}
    for radius, blocks in ((6, 8), (3, 4), (0, 2)):
        got = {r.doc_id: r.n_near for r in simhash.digest(docs, every=3, radius=radius, blocks=blocks).collect()}
        assert got == {i: sum((b ^ c).bit_count() <= radius for c in bits.values()) - 1 if i % 3 == 0 else None for i, b in bits.items()}


def test_search_of_repeated_and_missing_ids(spark):
    rows = [(None, "a b c d e f"), (0, "a b c d e f"), (0, None), (7, "a b c d e f")]
    got = simhash.digest(spark.createDataFrame(rows, "doc_id long, text string"), every=1).collect()
    assert sorted((str(r.doc_id), r.n_chars, r.n_near) for r in got) == [("0", 0, 0), ("0", 11, 2), ("7", 11, 2), ("None", 11, None)]
    assert simhash.digest(spark.createDataFrame([], "doc_id long, text string")).count() == 0
