"""The pipeline's stages on the smallest tables, each against a brute-force version of its own input."""

import hashlib
import os

import pytest

import corpus_pipeline
from affixlm.llm import pii
from affixlm.llm.common import cut

from test_text_dedup import WORD, brute_near, brute_repeats

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, seen = docs.columns, []
    for name, stage in corpus_pipeline.STAGES:
        before = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
        docs = cut(stage(spark, docs, SF))
        after = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
        assert docs.count() == len(after) and (name == "packing" or docs.columns == columns)
        if name == "quality":
            labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
            right = [(i in after) == (q == 1) for i, q in labels.items() if i in before]
            assert sum(right) >= 0.9 * len(right) and all(after[i] == before[i] for i in after)
        elif name == "minhash":
            assert after == {i: before[i] for i, x in brute_near(list(before.items())).items() if x[2]}
        elif name == "substring":
            want = brute_repeats(list(before.items()))
            assert set(after) == {i for i, x in want.items() if not (x[0] and x[0] == x[1])}
            assert all(hashlib.sha256(" ".join(WORD.findall(t or "")).encode()).hexdigest() == want[i][2] for i, t in after.items())
        elif name == "pii":
            assert set(after) == set(before) and not any(k in (0, 2) for t in after.values() for _, _, k in pii.base_spans(t or ""))
            assert all(after[i] == before[i] for i in after if not any(True for _ in pii.mentions(before[i] or "", pii.base_spans(before[i] or ""))))
        else:
            assert set(after) == set(before) and after == before
        seen.append(len(after))
    assert seen == sorted(seen, reverse=True) and seen[-1] > 0
