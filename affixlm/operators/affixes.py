"""The affix table, its compositions and the affix-sequence filter. Sides: 'p' and 's'."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def runs(gold: DataFrame) -> DataFrame:
    """(lang, side, pieces) of every non-empty affix run, one row per token."""
    side = lambda name, col: F.struct(F.lit(name).alias("side"), F.col(col).alias("pieces"))
    return gold.select("lang", F.inline(F.array(side("p", "prefixes"), side("s", "suffixes")))).where(F.size("pieces") > 0)


def from_seed(gold: DataFrame) -> DataFrame:
    """(lang, side, surface, pieces, n): runs as they stand in the seed."""
    return runs(gold).groupBy("lang", "side", F.array_join("pieces", "").alias("surface"), "pieces").agg(F.count("*").alias("n"))


def surfaces(table: DataFrame) -> DataFrame:
    return table.select("lang", "side", "surface").distinct()


def extend(table: DataFrame, extra: DataFrame) -> DataFrame:
    """(lang, side, surface) of the table and of a second list."""
    return surfaces(table).unionByName(extra.select("lang", "side", "surface")).distinct()


def attested(gold: DataFrame) -> DataFrame:
    """(lang, side, x, y): pieces that stand next to each other in a run of the seed."""
    pairs = F.transform(F.sequence(F.lit(1), F.size("pieces") - 1), lambda i: F.struct(F.element_at("pieces", i).alias("x"), F.element_at("pieces", i + 1).alias("y")))
    return runs(gold).where(F.size("pieces") > 1).select("lang", "side", F.inline(pairs)).distinct()


def _cut(surface: Column, mask: Column) -> Column:
    """Pieces of surface, cut after character i where bit i - 1 of mask is set."""
    marked = F.array_join(F.transform(F.sequence(F.lit(1), F.length(surface)), lambda i: F.concat(F.substring(surface, i, F.lit(1)), F.when(F.call_function("getbit", mask, F.least(i, F.lit(31)) - 1) == 1, "\x01").otherwise(""))), "")
    return F.split(marked, "\x01")


def compositions(table: DataFrame, how: str = "any") -> DataFrame:
    """(lang, side, surface, pieces): the table's surfaces, cut at each character position ('any'), into listed pieces ('table') or not at all ('none')."""
    base = surfaces(table)
    if how == "none":
        return base.withColumn("pieces", F.array("surface"))
    masks = F.sequence(F.lit(0), (F.pow(F.lit(2), F.length("surface") - 1) - 1).cast("int"))
    every = base.select("*", F.explode(masks).alias("mask")).select("lang", "side", "surface", _cut(F.col("surface"), F.col("mask")).alias("pieces"))
    if how == "any":
        return every
    listed = base.groupBy("lang", "side").agg(F.collect_set("surface").alias("listed"))
    return every.join(F.broadcast(listed), ["lang", "side"]).where(F.size(F.array_except("pieces", "listed")) == 0).drop("listed")


def sequence_filter(comps: DataFrame, gold: DataFrame, mode: str = "bigram") -> DataFrame:
    """Drops compositions whose run is not attested in the seed: by adjacent pairs, or as a whole ('sequence')."""
    if mode == "sequence":
        return comps.join(runs(gold).select("lang", "side", "pieces").distinct(), ["lang", "side", "pieces"], "left_semi")
    pairs = F.transform(F.sequence(F.lit(1), F.size("pieces") - 1), lambda i: F.struct(F.element_at("pieces", i).alias("x"), F.element_at("pieces", i + 1).alias("y")))
    joints = comps.where(F.size("pieces") > 1).select("*", F.inline(pairs))
    bad = joints.join(attested(gold), ["lang", "side", "x", "y"], "left_anti").select("lang", "side", "surface", "pieces").distinct()
    return comps.join(bad, ["lang", "side", "surface", "pieces"], "left_anti")


def match(types: DataFrame, table: DataFrame, min_stem: int = 1) -> DataFrame:
    """(lang, word, side, surface): listed surfaces a word begins or ends with. Heads and tails are probed by equality, up to the longest surface."""
    longest = surfaces(table).groupBy("lang").agg(F.max(F.length("surface")).alias("most"))
    probe = types.select("lang", "word").join(F.broadcast(longest), "lang").where(F.length("word") > min_stem)
    sizes = F.sequence(F.lit(1), F.least("most", F.length("word") - min_stem))
    head = F.transform(sizes, lambda n: F.struct(F.lit("p").alias("side"), F.substring(F.col("word"), F.lit(1), n).alias("surface")))
    tail = F.transform(sizes, lambda n: F.struct(F.lit("s").alias("side"), F.substring(F.col("word"), F.length("word") - n + 1, n).alias("surface")))
    return probe.select("lang", "word", F.inline(F.concat(head, tail))).join(surfaces(table), ["lang", "side", "surface"]).select("lang", "word", "side", "surface")


def candidates(types: DataFrame, comps: DataFrame, min_stem: int = 1) -> DataFrame:
    """(lang, word, prefixes, stem, suffixes): all splits of each word into a prefix run, a stem and a suffix run. The whole word is always one."""
    found = match(types, comps, min_stem).join(comps, ["lang", "side", "surface"])
    none = types.select("lang", "word", F.array().cast("array<string>").alias("pieces"), F.lit(0).alias("n"))
    side = lambda name: found.where(F.col("side") == name).select("lang", "word", "pieces", F.length("surface").alias("n")).unionByName(none)
    heads = side("p").withColumnsRenamed({"pieces": "prefixes", "n": "a"})
    tails = side("s").withColumnsRenamed({"pieces": "suffixes", "n": "b"})
    both = heads.join(tails, ["lang", "word"]).where(F.col("a") + F.col("b") <= F.length("word") - F.when((F.col("a") == 0) & (F.col("b") == 0), 0).otherwise(min_stem))
    return both.select("lang", "word", "prefixes", F.substring(F.col("word"), F.col("a") + 1, F.length("word") - F.col("a") - F.col("b")).alias("stem"), "suffixes")


def lattices(cands: DataFrame) -> DataFrame:
    """(lang, word, splits): the candidates of each word as one array."""
    return cands.groupBy("lang", "word").agg(F.array_sort(F.collect_list(F.struct("prefixes", "stem", "suffixes"))).alias("splits"))
