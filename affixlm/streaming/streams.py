"""Structured Streaming programs: segmentation, growth per micro-batch, out-of-vocabulary windows, running vocabulary, deduplication."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from affixlm.operators import decode
from affixlm.operators import text as T

DELAY = "1 hour"


def segment(docs: DataFrame, model: decode.Model) -> DataFrame:
    """Splits of a document stream under a frozen model; stateless, append mode."""
    hashed = docs.where("text IS NOT NULL").withColumn("h", F.md5("text"))
    return decode.beam(T.sentence_arrays(hashed).withColumn("start", F.lit(0).cast("long")), model)


def dedup(docs: DataFrame, ts: str = "ts", delay: str = DELAY) -> DataFrame:
    """Exact copies of texts go within the watermark."""
    return docs.withColumn("h", F.md5("text")).withWatermark(ts, delay).dropDuplicatesWithinWatermark(["h"])


def enrich(tokens: DataFrame, table: DataFrame) -> DataFrame:
    """Stream-static join: words whose head is a listed prefix of up to four letters, by equality on each head."""
    heads = F.transform(F.sequence(F.lit(1), F.least(F.lit(4), F.length("word"))), lambda n: F.substring(F.col("word"), F.lit(1), n))
    return tokens.select("*", F.explode(heads).alias("surface")).join(F.broadcast(table.where("side = 'p'").select("lang", "surface").distinct()), ["lang", "surface"])


def oov_rate(tokens: DataFrame, stems: DataFrame, width: str, slide: str | None = None, gap: str | None = None, ts: str = "ts", delay: str = DELAY) -> DataFrame:
    """tokens (lang, stem, ts): share of unknown stems by language and tumbling, sliding or session window."""
    known = stems.select("lang", "stem").distinct().withColumn("known", F.lit(1))
    met = tokens.withWatermark(ts, delay).join(known, ["lang", "stem"], "left")
    span = F.session_window(ts, gap) if gap else F.window(ts, width, slide) if slide else F.window(ts, width)
    return met.groupBy("lang", span.alias("w")).agg(F.count("*").alias("tokens"), F.sum(F.when(F.col("known").isNull(), 1).otherwise(0)).alias("unknown")).select("lang", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "tokens", "unknown")


class _Running(StatefulProcessor):
    def __init__(self, threshold: int, ttl_ms: int | None):
        self.threshold, self.ttl = threshold, ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.seen = handle.getValueState("seen", "n long", self.ttl)

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        was = self.seen.get()[0] if self.seen.exists() else 0
        now = was + sum(len(r) for r in rows)
        self.seen.update((now,))
        if was <= self.threshold < now:
            yield pd.DataFrame({"lang": [key[0]], "stem": [key[1]], "n": [now]})

    def close(self) -> None:
        pass


def running_vocab(splits: DataFrame, threshold: int = 10, ttl_ms: int | None = None) -> DataFrame:
    """A stem once, when its count passes the threshold. State: one count per (lang, stem); needs the RocksDB state store."""
    return splits.select("lang", "stem").groupBy("lang", "stem").transformWithStateInPandas(_Running(threshold, ttl_ms), "lang string, stem string, n long", "Update", "None")


def grow(docs: DataFrame, step, checkpoint: str):
    """One growth round per micro-batch: step(batch, batch_id) must write a version named by batch_id, so that a replay overwrites its own."""
    return docs.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True)


def late(rows: DataFrame, ts: str = "ts", order: str = "event_id", minutes: int = 60) -> DataFrame:
    """Batch twin of the watermark: rows in arrival order, marked late if they are more than the delay behind the latest time seen before."""
    from pyspark.sql import Window

    before = Window.orderBy(order).rowsBetween(Window.unboundedPreceding, -1)  # a test twin on bounded tables
    return rows.withColumn("late", F.coalesce(F.col(ts) < F.max(ts).over(before) - F.make_dt_interval(F.lit(0), F.lit(0), F.lit(minutes)), F.lit(False)))
