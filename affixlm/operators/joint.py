"""Joint segmentation and tagging: tag trigrams, emissions, and the tables the joint decoder needs."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from affixlm.sources.io import stored

from . import gold as G
from . import lm as L


def tag_trigrams(gold: DataFrame) -> DataFrame:
    return L.count(L.stream(gold, F.col("tags")))


def pairs(gold: DataFrame) -> DataFrame:
    """(lang, t, m, n): tag and marked morpheme."""
    zipped = gold.select("lang", "tags", G.morphemes().alias("morphs")).select("lang", F.inline(F.arrays_zip("tags", "morphs"))).toDF("lang", "t", "m")
    return zipped.groupBy("lang", "t", "m").agg(F.count("*").alias("n"))


def emission(gold: DataFrame) -> DataFrame:
    """(lang, t, m, n, p): p(m | t), with once-seen stems a second time as the unknown class of their tag."""
    seen = pairs(gold)
    stem = ~(F.col("m").endswith("#") | F.col("m").startswith("+"))
    total = seen.where(stem).groupBy("lang", "m").agg(F.sum("n").alias("all")).where(F.col("all") == 1)
    unknown = seen.where(stem).join(total, ["lang", "m"], "left_semi").groupBy("lang", "t").agg(F.sum("n").alias("n")).select("lang", "t", F.lit(L.UNKNOWN).alias("m"), "n")
    every = seen.unionByName(unknown)
    return every.withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy("lang", "t")))


def tables(gold: DataFrame) -> dict[str, tuple]:
    """Per language: tag trigram rows, weights, emissions, tags of each morpheme, tags of the unknown class (all bounded by the seed).

    A stem that the seed doesn't have is one of many of its class: the class's emission is shared out over as many stems as the seed has, else unknown stems would be likelier than known ones."""
    c3 = stored(tag_trigrams(gold))
    out: dict[str, list] = {}
    for r in c3.collect():
        out.setdefault(r["lang"], [[], None, {}, {}, {}])[0].append((r["a"], r["b"], r["m"], r["n"]))
    for lang, rows in L.arrays(c3).items():
        out[lang][1] = L.left_out(*rows)
    for r in emission(gold).collect():
        _, _, emit, options, open_tags = out[r["lang"]]
        if r["m"] == L.UNKNOWN:
            open_tags[r["t"]] = math.log(r["p"])
        else:
            emit[r["t"], r["m"]] = math.log(r["p"])
            options.setdefault(r["m"], []).append(r["t"])
    for v in out.values():
        stems = sum(not (m.endswith("#") or m.startswith("+")) for m in v[3])
        v[4] = {t: p - math.log(max(stems, 1)) for t, p in v[4].items()}
    return {k: tuple(v) for k, v in out.items()}
