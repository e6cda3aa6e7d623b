"""Unsupervised acquisition of stems from machine-split text: frequency, affix likelihood, and context filters. Splits have one row per token, or one per different split with its tokens as n."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

THRESHOLD, MARGIN, CAP_TOKENS = 10, 0.2, 5


def _tokens(splits: DataFrame) -> Column:
    return F.sum("n") if "n" in splits.columns else F.count("*")


def frequent(splits: DataFrame, vocabulary: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(lang, stem, n): stems outside vocabulary (lang, stem) seen more than threshold times."""
    return splits.groupBy("lang", "stem").agg(_tokens(splits).alias("n")).where(F.col("n") > threshold).join(vocabulary.select("lang", "stem").distinct(), ["lang", "stem"], "left_anti")


def _run(column: str) -> Column:
    return F.array_join(column, "")


def _edges(word: str, most: Column, tail: bool) -> Column:
    sizes = F.sequence(F.lit(1), F.least(most, F.length(word)))
    cut = (lambda n: F.substring(F.col(word), F.length(word) - n + 1, n)) if tail else (lambda n: F.substring(F.col(word), F.lit(1), n))
    return F.when((most > 0) & (F.length(word) > 0), F.transform(sizes, cut)).otherwise(F.array().cast("array<string>"))


def _begun(column: str, surface: str, match: str, suffix: bool) -> Column:
    """Whether a surface is the token's whole run ('exact'), or ends at a morpheme border of it ('boundary')."""
    if match == "exact":
        return _run(column) == F.col(surface)
    size = F.size(column)
    cuts = F.transform(F.sequence(F.lit(1), size), lambda i: F.array_join(F.slice(column, i, size) if suffix else F.slice(column, F.lit(1), i), ""))
    return F.when(size > 0, F.array_contains(cuts, F.col(surface))).otherwise(False)


def likelihood(gold: DataFrame, table: DataFrame, side: str, match: str = "exact") -> DataFrame:
    """(lang, surface, num, den, score): tokens with the affix over tokens that begin (end) with its letters; den 0 gives null."""
    own = table.where(F.col("side") == side).select("lang", "surface").distinct()
    most = own.groupBy("lang").agg(F.max(F.length("surface")).alias("most"))
    column = "prefixes" if side == "p" else "suffixes"
    types = gold.groupBy("lang", "word", column).agg(F.count("*").alias("n")).join(F.broadcast(most), "lang")
    met = types.select("lang", column, "n", F.explode(_edges("word", F.col("most"), side == "s")).alias("surface")).join(own, ["lang", "surface"])
    got = met.groupBy("lang", "surface").agg(F.sum(F.when(_begun(column, "surface", match, side == "s"), F.col("n")).otherwise(0)).alias("num"), F.sum("n").alias("den"))
    out = own.join(got, ["lang", "surface"], "left").na.fill(0, ["num", "den"])
    return out.withColumn("score", F.round(F.try_divide("num", "den"), 6))


def pair_likelihood(gold: DataFrame, table: DataFrame, match: str = "exact") -> DataFrame:
    """(lang, p, s, num, den, score): both edges at once, for pairs of listed surfaces that some token's edges show."""
    runs = gold.groupBy("lang", "word", "prefixes", "suffixes").agg(F.count("*").alias("n"))
    sides = {}
    for side in ("p", "s"):
        own = table.where(F.col("side") == side).select("lang", F.col("surface")).distinct()
        most = own.groupBy("lang").agg(F.max(F.length("surface")).alias("most"))
        words = runs.select("lang", "word").distinct().join(F.broadcast(most), "lang")
        sides[side] = words.select("lang", "word", F.explode(_edges("word", F.col("most"), side == "s")).alias("surface")).join(own, ["lang", "surface"])
    met = runs.join(sides["p"].withColumnRenamed("surface", "p"), ["lang", "word"]).join(sides["s"].withColumnRenamed("surface", "s"), ["lang", "word"]).where(F.length("p") + F.length("s") <= F.length("word"))
    hit = _begun("prefixes", "p", match, False) & _begun("suffixes", "s", match, True)
    got = met.groupBy("lang", "p", "s").agg(F.sum(F.when(hit, F.col("n")).otherwise(0)).alias("num"), F.sum("n").alias("den"))
    return got.withColumn("score", F.round(F.try_divide("num", "den"), 6))


def likelihood_filter(stems: DataFrame, p: DataFrame, s: DataFrame, ps: DataFrame, tau: float, min_den: int = 1) -> DataFrame:
    """stems without those that have a likely prefix, suffix or pair at their edges, as proper parts."""
    sure = lambda df: df.where((F.col("score") >= tau) & (F.col("den") >= min_den))
    for df, tail in ((p, False), (s, True)):
        own = sure(df).select("lang", "surface")
        most = own.groupBy("lang").agg(F.max(F.length("surface")).alias("most"))
        each = stems.join(F.broadcast(most), "lang").where(F.length("stem") > 1).withColumn("inner", F.least("most", F.length("stem") - 1))
        bad = each.select("lang", "stem", F.explode(_edges("stem", F.col("inner"), tail)).alias("surface")).join(F.broadcast(own), ["lang", "surface"]).select("lang", "stem").distinct()
        stems = stems.join(bad, ["lang", "stem"], "left_anti")
    pairs = F.broadcast(sure(ps).select("lang", "p", "s"))
    most = sure(ps).groupBy("lang").agg(F.max(F.length("p")).alias("most"))
    each = stems.join(F.broadcast(most), "lang").where(F.length("stem") > 2).select("lang", "stem", F.explode(_edges("stem", F.col("most"), False)).alias("p")).join(pairs, ["lang", "p"])
    bad = each.where(F.col("stem").endswith(F.col("s")) & (F.length("p") + F.length("s") < F.length("stem"))).select("lang", "stem").distinct()
    return stems.join(bad, ["lang", "stem"], "left_anti")


def neighbours(splits: DataFrame) -> DataFrame:
    """(lang, stem, side, affix): the affix directly at each side of the stem of each token; null without one."""
    pair = lambda side, col: F.struct(F.lit(side).alias("side"), col.alias("affix"))
    last = F.when(F.size("prefixes") > 0, F.element_at("prefixes", -1))
    first = F.when(F.size("suffixes") > 0, F.element_at("suffixes", 1))
    return splits.select("lang", "stem", *(["n"] if "n" in splits.columns else []), F.inline(F.array(pair("p", last), pair("s", first))))


def context_unseen(stems: DataFrame, splits: DataFrame, gold: DataFrame) -> DataFrame:
    """stems without those that stand next to an affix the seed does not have on that side."""
    seen = neighbours(gold).where("affix IS NOT NULL").select("lang", "side", "affix").distinct()
    bad = neighbours(splits).where("affix IS NOT NULL").select("lang", "stem", "side", "affix").distinct().join(seen, ["lang", "side", "affix"], "left_anti").select("lang", "stem").distinct()
    return stems.join(bad, ["lang", "stem"], "left_anti")


def shares(splits: DataFrame) -> DataFrame:
    """(lang, stem, side, affix, n, tokens, share) of each affix next to each stem."""
    size = splits.groupBy("lang", "stem").agg(_tokens(splits).alias("tokens"))
    got = neighbours(splits).where("affix IS NOT NULL").groupBy("lang", "stem", "side", "affix").agg(_tokens(splits).alias("n"))
    return got.join(size, ["lang", "stem"]).withColumn("share", F.col("n") / F.col("tokens"))


def caps(gold: DataFrame, margin: float = MARGIN, least: int = CAP_TOKENS, mode: str = "add") -> DataFrame:
    """(lang, side, affix, cap): the greatest share over seed stems with enough tokens, plus margin (or times 1 + 2 margin)."""
    top = shares(gold).where(F.col("tokens") >= least).groupBy("lang", "side", "affix").agg(F.max("share").alias("top"))
    return top.select("lang", "side", "affix", F.round(F.col("top") + margin if mode == "add" else F.col("top") * (1 + 2 * margin), 6).alias("cap"))


def context_share(stems: DataFrame, splits: DataFrame, cap: DataFrame) -> DataFrame:
    """stems without those that carry some affix in a greater share of their tokens than its cap."""
    bad = shares(splits).join(F.broadcast(cap), ["lang", "side", "affix"]).where(F.round("share", 6) > F.col("cap")).select("lang", "stem").distinct()
    return stems.join(bad, ["lang", "stem"], "left_anti")


def harvest(splits: DataFrame, vocabulary: DataFrame, gold: DataFrame, table: DataFrame, threshold: float = THRESHOLD, tau: float = 0.5, context: bool = False) -> DataFrame:
    """(lang, stem, n): new stems that pass all filters; context for the largest seed only, as published."""
    stems = frequent(splits, vocabulary, threshold)
    stems = likelihood_filter(stems, likelihood(gold, table, "p"), likelihood(gold, table, "s"), pair_likelihood(gold, table), tau)
    if context:
        stems = context_share(context_unseen(stems, splits, gold), splits, caps(gold))
    return stems
