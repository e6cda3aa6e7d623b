"""Trees kept as a table: edits encode only what they touch, and give the counts of a whole new encoding."""

import random

from pyspark.sql import functions as F

from affixlm.llm import token_counts

KIND = "array<struct<start:int,end:int,new:string>>"


def test_edits_of_kept_trees_equal_whole_counts(spark, tmp_path):
    rnd = random.Random(8)
    texts = [None, "", "x", "  \n ", *("".join(rnd.choice(["word ", "it's ", "éa", "  ", "\n", "12345 ", "!? "]) for _ in range(rnd.randint(1, 1500))) for _ in range(30))]
    docs = spark.createDataFrame([(i, t, "clash") for i, t in enumerate(texts)], "doc_id long, text string, lengths string")
    token_counts.build(docs, size=16).write.parquet(str(tmp_path / "kept"))
    kept = spark.read.parquet(str(tmp_path / "kept"))
    encode = token_counts.encoding(token_counts.RANKS).encode_ordinary
    assert {r.doc_id: r.n_tokens for r in kept.collect()} == {i: len(encode(t or "")) for i, t in enumerate(texts)}
    now = [t or "" for t in texts]
    for _ in range(2):  # the second round starts from trees that were edited
        plan = {}
        for i, t in enumerate(now):
            a, b = sorted((rnd.randint(0, len(t)), rnd.randint(0, len(t))))
            plan[i] = [(a, min(b, a + 30), rnd.choice(["", " ", "new's words", "\n\n"])), (len(t), len(t) + 9, " end")]
            now[i] = t[:a] + plan[i][0][2] + t[min(b, a + 30) :] + " end"
        plan.pop(4)
        now[4] = next(r.text for r in kept.where("doc_id = 4").collect())
        asked = spark.createDataFrame(list(plan.items()), f"doc_id long, edits {KIND}")
        got = token_counts.apply_edits(kept.join(asked, "doc_id", "left"), F.col("edits"), size=16, with_text=True)
        rows = {r.doc_id: r for r in got.collect()}
        assert {i: (r.text, r.n_edited) for i, r in rows.items()} == {i: (t, len(encode(t))) for i, t in enumerate(now)}
        assert rows[4].encoded_again == 0 and sum(r.encoded_again for r in rows.values()) < 0.5 * sum(map(len, now))
        kept = got.select("doc_id", "text", F.col("n_edited").alias("n_tokens"), "lengths", "counts")
    assert token_counts.apply_edits(kept.limit(0), F.lit(None)).count() == 0
