"""Rows that repeat an id with other texts lose nothing, different words are never one, and ids that are no whole numbers are errors."""

import pytest

import corpus_pipeline
from affixlm.llm import metric_join, minhash, recompress, token_counts, words

import numpy as np


def test_no_words_are_lost(spark):
    a, u = (" ".join(f"{x}{i}" for i in range(k)) for x, k in (("a", 60), ("u", 80)))
    rows = [(1, a), (2, a + " tail end"), (2, u)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((r.doc_id, r.n_words, r.n_removed) for r in recompress.digest(docs).collect())
    assert got == [(1, 60, 0), (2, 62, 60), (2, 80, 0)]
    assert sorted(r.text for r in recompress.remove_repeats(docs).collect()) == sorted([a, "tail end", u])


def test_one_row_of_a_group_stays(spark):
    a, b = (" ".join(f"{x}{i}" for i in range(60)) for x in "ab")
    rows = [(5, a), (5, b), (3, a), (5, b), (7, b.upper()), (7, None), (7, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((r.doc_id, r.component_id, r.kept) for r in minhash.near_duplicates(docs).collect())
    assert got == sorted([(5, 3, False), (5, 5, True), (3, 3, True), (5, 5, True), (7, 5, False), (7, 7, True), (7, 7, True)])
    left = [(r.doc_id, r.text) for r in corpus_pipeline.near_dedup(spark, docs, "").collect()]
    assert sorted(left, key=str) == sorted([(3, a), (5, b), (7, None), (7, None)], key=str)


def test_words_of_one_pattern_differ(spark):
    thue = [bin(i).count("1") % 2 for i in range(2048)]
    x, y = ("".join("ab"[t ^ flip] for t in thue) for flip in (0, 1))
    assert [(r.doc_id, r.component_id) for r in minhash.near_duplicates(spark.createDataFrame([(1, x), (2, y)], "doc_id long, text string")).orderBy("doc_id").collect()] == [(1, 1), (2, 2)]
    texts = [x[:500], y[:500], *(f"w{i}" for i in range(3000)), "a" * 8, "a" * 9, "a" * 16, "b" * 600, "b" * 601]
    buf = np.frombuffer(" ".join(texts).encode(), np.uint8)
    _, _, h, _ = words.word_table(buf, np.array([0, len(buf)]))
    assert len(np.unique(h)) == len(texts) and len(np.unique(words.second(h))) == len(texts)
    both = ["".join("xy"[t ^ flip] for t in thue[:256]) for flip in (0, 1)]
    grams = [words.grams(words.word_table(np.frombuffer(" ".join(s).encode(), np.uint8), np.array([0, 511]))[2], 256) for s in both]
    assert grams[0][0] != grams[1][0]


def test_ids_must_be_numbers(spark):
    docs = spark.createDataFrame([("x", "a b", [1.0], 1)], "doc_id string, text string, embedding array<float>, label int")
    for call in (minhash.near_duplicates, recompress.digest, token_counts.count, lambda d: metric_join.near_duplicates(d, "doc_id")):
        with pytest.raises(TypeError):
            call(docs)
