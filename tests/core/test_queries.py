"""SQL twins on the smallest tables, decoders against each other, sources, streams and edge inputs."""

import importlib
import os

import pytest
from pyspark.sql import functions as F

from affixlm.operators import bootstrap, decode
from affixlm.operators import gold as G
from affixlm.operators import text as T
from affixlm.plans import queries as Q
from affixlm.plans import relational as R
from affixlm.sources import io
from affixlm.streaming import streams

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FAST = ("tokens_by_lang", "gold_types", "gold_pivot", "affix_table", "affix_compositions", "attested_affix_pairs", "trigrams", "lm_ml", "lambda_loo", "unk_counts", "candidates_filtered", "p_score", "ps_score", "join_range_spans", "join_asof_events", "win_session", "agg_grouping_sets", "fn_string")


@pytest.mark.parametrize("name", FAST)
def test_spark_equals_sql(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    df = {**Q.QUERIES, **R.QUERIES}[name](spark, SF)
    cols = sorted(df.columns)
    want = con.sql({**Q.ORACLES, **R.ORACLES}[name]).select(*[f'"{c}"' for c in cols]).fetchall()
    shown = lambda rows: sorted(tuple("" if v is None else f"{float(v):.6f}" if isinstance(v, float) or type(v).__name__ == "Decimal" else str(int(v)) if isinstance(v, bool) else str(v) if not isinstance(v, int) else f"{float(v):.6f}" for v in r) for r in rows)
    assert shown(df.select(*cols).collect()) == shown(want)


def test_decoders_agree_and_streams_equal_batch(spark, tmp_path):
    c = Q.Corpus(spark, SF, "en", 1000)
    s = Q.seed_state(c)
    sents = c.sentences("test").where(F.size("words") <= 30).limit(60).cache()
    model = s.model()
    exact = decode.beam(sents, model, None).select("h", "sent_no", "tok_no", F.round("logp", 6).alias("logp"))
    for other in (decode.beam(sents, model, 200), decode.lattice_join(sents, s.c3, s.weights, s.comps)):
        assert exact.exceptAll(other.select("h", "sent_no", "tok_no", F.round("logp", 6).alias("logp"))).count() == 0
    narrow = decode.beam(sents, model, 1).select("h", "sent_no", F.col("logp").alias("x")).distinct()
    assert exact.select("h", "sent_no", "logp").distinct().join(narrow, ["h", "sent_no"]).where("x > logp + 1e-5").count() == 0
    assert decode.nbest(sents, model, 2).where("rank = 1").count() == sents.count()

    docs = c.docs.select("doc_id", "text", "lang").limit(20)
    docs.write.parquet(f"{tmp_path}/in")
    source = spark.readStream.schema(docs.schema).parquet(f"{tmp_path}/in")
    q = streams.segment(source, model).writeStream.format("memory").queryName("affixlm_splits").trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/cp").start()
    q.awaitTermination()
    batch = streams.segment(docs, model).select("h", "sent_no", "tok_no", G.render().alias("s"))
    assert batch.exceptAll(spark.table("affixlm_splits").select("h", "sent_no", "tok_no", G.render().alias("s"))).count() == 0

    io.write_model(s, f"{tmp_path}/model", 3)
    again = io.read_model(spark, f"{tmp_path}/model", 3)
    assert again.c3.select("lang", "a", "b", "m", "n").exceptAll(s.c3.select("lang", "a", "b", "m", "n")).count() == 0
    gold = c.gold().select("lang", "h", "sent_no", "tok_no", "word", "prefixes", "stem", "suffixes")
    io.write_marked_text(gold, f"{tmp_path}/marked")
    back = io.read_marked_text(spark, f"{tmp_path}/marked").select("word", "prefixes", "stem", "suffixes")
    assert back.exceptAll(gold.select("word", "prefixes", "stem", "suffixes")).count() == 0 and back.count() == gold.count()


def test_growth_is_monotone(spark):
    c = Q.Corpus(spark, SF, "en", 1000)
    rounds, states = bootstrap.run(c.placed, c.gold_all(), bootstrap.Config(seed=1000, parts=1, threshold=2))
    assert [r["round"] for r in rounds] == [0, 1] and rounds[1]["stems"] >= rounds[0]["stems"]
    assert states[0].stems.join(states[1].stems, ["lang", "stem"], "left_anti").count() == 0


def test_edge_inputs(spark):
    rows = [(1, None, "en"), (2, "", "en"), (3, "a", "en"), (4, "ß", "de"), (5, "ALL CAPS HERE", "en"), (6, "word%%% other", "en"), (7, "the " * 5000, "en"), (8, "漢字 слово", "xx")]
    docs = T.dedup(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    tokens = T.tokens(T.sentence_arrays(docs)).withColumn("pos", F.lit(0))
    g = G.split(tokens)
    assert g.where(F.concat(F.array_join("prefixes", ""), "stem", F.array_join("suffixes", "")) != F.col("word")).count() == 0
    assert g.count() == 1 + 1 + 3 + 2 + 5000 + 2


def test_schema_drift_is_refused(spark, tmp_path):
    spark.range(3).write.parquet(f"{tmp_path}/labels.parquet")
    with pytest.raises(io.SchemaDrift):
        io.read_table(spark, str(tmp_path), "labels")


def test_entry_module():
    e = importlib.import_module("__spark_entry__")
    assert set(e.oracle_sql()) <= set(e.queries())
