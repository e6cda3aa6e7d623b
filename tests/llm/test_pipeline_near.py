"""The pipeline's near-duplicate stage against brute force at similarity 0.8."""

import os
import random

import pytest

import corpus_pipeline

from test_minhash_thresholds import brute_at, pairs
from test_text_dedup import corpus

SF = "/root/testdata/sf0.001"


def test_stage_links_at_four_fifths(spark):
    rnd = random.Random(1)
    words = [f"v{rnd.randrange(10**9)}" for _ in range(104)]
    near = [(10_000, " ".join(words)), (10_001, " ".join("x" if i in (30, 70) else w for i, w in enumerate(words)))]  # 90 of 110
    rows = [*corpus(3), *near, *[(20_000 + i, t) for i, t in pairs(49, 20, 5)]]
    want = {i for i, x in brute_at(rows, 100, 80).items() if x[2]}
    assert 10_001 not in want and 10_001 in {i for i, x in brute_at(rows, 100, 85).items() if x[2]}
    got = corpus_pipeline.near_dedup(spark, spark.createDataFrame(rows, "doc_id long, text string").repartition(3), "")
    assert sorted(r.doc_id for r in got.collect()) == sorted(want)


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_stage_on_given_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    want = {i for i, x in brute_at([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()], 100, 80).items() if x[2]}
    assert {r.doc_id for r in corpus_pipeline.near_dedup(spark, docs, SF).select("doc_id").collect()} == want
