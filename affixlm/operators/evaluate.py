"""Accuracy measures. pred and gold have one row per token with (lang, h, sent_no, tok_no) and a split."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import gold as G

KEY = ["lang", "h", "sent_no", "tok_no"]


def compare(pred: DataFrame, gold: DataFrame) -> DataFrame:
    """gold rows with predicted and right; splits as text."""
    p = pred.select("lang", "h", "start", G.render().alias("predicted"))
    g = gold.select("lang", "h", "pos", "word", "stem", G.render().alias("gold"), "prefixes", "suffixes")
    met = g.join(p, (g["lang"] == p["lang"]) & (g["h"] == p["h"]) & (g["pos"] == p["start"]), "left").select(g["lang"], g["h"], "pos", "word", g["stem"], "gold", g["prefixes"], g["suffixes"], "predicted")
    return met.withColumn("wrong", (~F.col("gold").eqNullSafe(F.col("predicted"))).cast("int"))


def wer(compared: DataFrame, *by: str) -> DataFrame:
    """Share of tokens whose full split differs, in percent."""
    return compared.groupBy("lang", *by).agg(F.count("*").alias("tokens"), F.sum("wrong").cast("long").alias("errors"), F.round(100 * F.sum("wrong") / F.count("*"), 6).alias("wer"))


def vocab_size(c3: DataFrame) -> DataFrame:
    m = c3.select("lang", "m").distinct().where("m <> '<unk>'")
    affix = F.col("m").endswith("#") | F.col("m").startswith("+")
    return m.groupBy("lang").agg(F.count("*").alias("morphemes"), F.sum(F.when(affix, 0).otherwise(1)).cast("long").alias("stems"), F.sum(F.when(affix, 1).otherwise(0)).cast("long").alias("affixes"))


def oov_ratio(gold: DataFrame, stems: DataFrame) -> DataFrame:
    """Share of tokens, and of types of gold stems, that are not among stems (lang, stem)."""
    g = gold.select("lang", "stem").join(stems.select("lang", "stem").distinct().withColumn("known", F.lit(1)), ["lang", "stem"], "left")
    miss = F.when(F.col("known").isNull(), 1).otherwise(0)
    return g.groupBy("lang").agg(F.round(100 * F.avg(miss), 6).alias("oov_tokens"), F.round(100 * F.countDistinct(F.when(F.col("known").isNull(), F.col("stem"))) / F.countDistinct("stem"), 6).alias("oov_types"))


def pivot_word() -> Column:
    out = F.lit(False)
    for lang, word in G.PIVOTS.items():
        out = out | ((F.col("lang") == lang) & (F.col("word") == word))
    return out


def error_buckets(compared: DataFrame, stems: DataFrame) -> DataFrame:
    """Wrong tokens: unknown stem, else pivot word, else other."""
    wrong = compared.where("wrong = 1").join(stems.select("lang", "stem").distinct().withColumn("known", F.lit(1)), ["lang", "stem"], "left")
    name = F.when(F.col("known").isNull(), "unknown stem").when(pivot_word(), "pivot").otherwise("other")
    return wrong.groupBy("lang", name.alias("bucket")).agg(F.count("*").alias("errors")).withColumn("share", F.round(100 * F.col("errors") / F.sum("errors").over(Window.partitionBy("lang")), 6))


def borders(split: Column) -> Column:
    """Offsets of morpheme borders of a rendered split."""
    sizes = F.transform(F.split(F.regexp_replace(split, "[#+]", ""), " "), lambda x: F.length(x))
    ends = F.transform(F.sequence(F.lit(1), F.size(sizes)), lambda i: F.aggregate(F.slice(sizes, F.lit(1), i), F.lit(0), lambda s, x: s + x))
    return F.slice(ends, F.lit(1), F.size(ends) - 1)


def boundary_prf(compared: DataFrame) -> DataFrame:
    b = compared.where("predicted IS NOT NULL").select("lang", borders(F.col("gold")).alias("g"), borders(F.col("predicted")).alias("p"))
    c = b.groupBy("lang").agg(F.sum(F.size(F.array_intersect("g", "p"))).alias("hit"), F.sum(F.size("g")).alias("gold"), F.sum(F.size("p")).alias("pred"))
    return c.select("lang", F.round(F.try_divide("hit", "pred"), 6).alias("precision"), F.round(F.try_divide("hit", "gold"), 6).alias("recall"), F.round(F.try_divide(2 * F.col("hit"), F.col("gold") + F.col("pred")), 6).alias("f1"))


def lattice_stats(gold: DataFrame, cands: DataFrame) -> DataFrame:
    """Share of tokens whose gold split is among the candidates, and mean candidates per token."""
    size = cands.groupBy("lang", "word").agg(F.count("*").alias("c"), F.collect_set(G.render()).alias("all"))
    met = gold.select("lang", "word", G.render().alias("gold")).groupBy("lang", "word", "gold").agg(F.count("*").alias("n")).join(size, ["lang", "word"])
    return met.groupBy("lang").agg(F.round(F.sum(F.col("n") * F.array_contains("all", F.col("gold")).cast("int")) / F.sum("n"), 6).alias("coverage"), F.round(F.sum(F.col("n") * F.col("c")) / F.sum("n"), 6).alias("fan_out"))


def perplexity(events: DataFrame) -> DataFrame:
    """events (lang, p, n): log-likelihood and perplexity per morpheme."""
    return events.groupBy("lang").agg(F.sum("n").alias("events"), F.round(F.sum(F.col("n") * F.log("p")), 4).alias("log_likelihood"), F.round(F.exp(-F.sum(F.col("n") * F.log("p")) / F.sum("n")), 4).alias("perplexity"))


def relative_reduction(errors: DataFrame, order: list[str]) -> DataFrame:
    """errors (lang, system, wer): reduction of each system against the one before it in order."""
    place = F.array_position(F.array(*map(F.lit, order)), F.col("system"))
    before = Window.partitionBy("lang").orderBy("place")
    e = errors.withColumn("place", place).withColumn("was", F.lag("wer").over(before))
    return e.select("lang", "system", "wer", F.round(100 * F.try_divide(F.col("was") - F.col("wer"), F.col("was")), 4).alias("reduction"))
