"""Corpus cuts in a hash order: seed, raw parts, development and test words.

Positions come from a two-level prefix sum: totals of hash buckets (a bounded table), then documents within a bucket; no window spans a language."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from affixlm.sources.io import stored

from . import text as T

BUCKET_DIGITS = 3
#: Texts with more copies than this are sent on once, so that no task gets a large group of copies.
MANY = 100
TEST, DEV = 28_449, 10_000
#: Of placed sentences, a file has one for each FILES words of the greatest language, and LEAST at least, so that a short stretch of places is read by several tasks.
FILES, LEAST = 1000, 1000


def positions(sents: DataFrame) -> DataFrame:
    """sents with start, the position of its first word in its language's order of (text hash, sentence), and total, the words of the language."""
    sized = sents.withColumn("size", F.size("words").cast("long"))
    docs = sized.groupBy("lang", "h").agg(F.sum("size").alias("n")).withColumn("bucket", F.substring("h", 1, BUCKET_DIGITS))
    totals = docs.groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    before = Window.partitionBy("lang").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    heads = totals.select("lang", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("head"), F.sum("n").over(Window.partitionBy("lang")).alias("total"))
    inside = Window.partitionBy("lang", "bucket").orderBy("h").rowsBetween(Window.unboundedPreceding, -1)
    placed = docs.withColumn("own", F.coalesce(F.sum("n").over(inside), F.lit(0))).join(heads, ["lang", "bucket"]).select("lang", "h", (F.col("head") + F.col("own")).alias("doc_start"), "total")
    within = Window.partitionBy("lang", "h").orderBy("sent_no").rowsBetween(Window.unboundedPreceding, -1)
    return sized.withColumn("ahead", F.coalesce(F.sum("size").over(within), F.lit(0))).join(placed, ["lang", "h"]).withColumn("start", F.col("doc_start") + F.col("ahead")).drop("size", "ahead", "doc_start")


def place(docs: DataFrame) -> DataFrame:
    """`positions` of the sentences of all distinct texts of docs (doc_id, lang, text), written in the order of language and place. Texts are sent on once, and cut into words where they arrive."""
    keyed = docs.where("text IS NOT NULL AND lang IS NOT NULL").select("lang", "doc_id", "text", F.md5("text").alias("h")).withColumn("bucket", F.substring("h", 1, BUCKET_DIGITS))
    sizes = stored(keyed.select("lang", "h", "bucket", "doc_id", F.regexp_count(F.lower("text"), F.lit(T.LETTERS)).cast("long").alias("n")).groupBy("lang", "bucket", "h").agg(F.max("n").alias("n"), F.min("doc_id").alias("least"), F.count("*").alias("copies")))
    before = Window.partitionBy("lang").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    totals = sizes.groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    heads = totals.select("lang", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("head"), F.sum("n").over(Window.partitionBy("lang")).alias("total"))
    many = sizes.where(F.col("copies") > MANY).select("lang", "h", "least")
    sent = keyed.join(F.broadcast(many), ["lang", "h"], "left").where("least IS NULL OR doc_id <= least").drop("least").repartitionByRange("lang", "bucket")
    once = sent.groupBy("lang", "bucket", "h").agg(F.min("doc_id").alias("doc_id"), F.min("text").alias("text"))
    cut = F.transform(F.split("text", T.SENTENCE_BREAK), lambda s: T.words(s))
    sents = once.select("lang", "bucket", "h", "doc_id", F.posexplode_outer(cut).alias("sent_no", "words")).where(F.size("words") > 0)  # outer: an inferred filter would cut the words twice
    ahead = Window.partitionBy("lang", "bucket").orderBy("h", "sent_no").rowsBetween(Window.unboundedPreceding, -1)
    each = sents.withColumn("ahead", F.coalesce(F.sum(F.size("words").cast("long")).over(ahead), F.lit(0))).join(F.broadcast(heads), ["lang", "bucket"])
    most = totals.groupBy("lang").agg(F.sum("n").alias("n")).agg(F.max("n").alias("n")).first()["n"] or 0
    return stored(each.select("lang", "h", "doc_id", "sent_no", "words", "total", (F.col("head") + F.col("ahead")).alias("start")), max(most // FILES, LEAST))


def test_size(total: Column | str = "total") -> Column:
    return F.least(F.lit(TEST), F.floor(F.col(total) / 8) if isinstance(total, str) else F.floor(total / 8)).cast("long")


def dev_size(total: str = "total") -> Column:
    return F.least(F.lit(DEV), F.floor(F.col(total) / 16)).cast("long")


def interval(role: str, seed: int, parts: int = 1, part: int = 0) -> tuple[Column, Column]:
    """[from, to) of a role: seed, raw (one of `parts` equal parts after the seed), dev, test."""
    total = F.col("total")
    test, dev = total - test_size(), total - test_size() - dev_size()
    if role == "seed":
        return F.lit(0), F.lit(seed)
    if role == "raw":
        room = dev - seed
        return F.floor(room * part / parts) + seed, F.floor(room * (part + 1) / parts) + seed
    return (dev, test) if role == "dev" else (test, total)


def portion(placed: DataFrame, bounds: tuple[Column, Column]) -> DataFrame:
    """The sentences within bounds, cut where they straddle them."""
    a = F.greatest(bounds[0] - F.col("start"), F.lit(0)).cast("int")
    b = F.least(bounds[1] - F.col("start"), F.size("words").cast("long")).cast("int")
    held = placed.withColumns({"__a": a, "__b": b}).where("__a < __b")
    words, start = F.slice("words", F.col("__a") + 1, F.greatest(F.col("__b") - F.col("__a"), F.lit(0))), F.col("start") + F.col("__a")
    before = F.when(F.col("__a") > 0, F.get("words", F.col("__a") - 1))
    return held.withColumns({"prev_word": before, "start": start, "words": words}).drop("__a", "__b")


def assign(placed: DataFrame, seed: int, parts: int) -> DataFrame:
    """(lang, role, part, n): the sizes of all cuts."""
    out = []
    for role, k in (("seed", 0), *(("raw", i) for i in range(parts)), ("dev", 0), ("test", 0)):
        cutting = portion(placed, interval(role, seed, parts, k))
        out.append(cutting.groupBy("lang").agg(F.sum(F.size("words")).cast("long").alias("n")).select("lang", F.lit(role).alias("role"), F.lit(k).alias("part"), "n"))
    total = out[0]
    for df in out[1:]:
        total = total.union(df)
    return total
