"""Interpolated trigram model over morphemes: counts, smoothing weights, the unknown class, lookup tables.

History runs across word borders; two pads open a sentence and are never predicted. Lower orders are rolled up from the trigram table, so all sums agree."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import gold as G

PAD, UNKNOWN, FRACTION = "<s>", "<unk>", 1e-9
BUCKET_EDGES = (1, 2, 4, 10, 100)


def stream(splits: DataFrame, extra: Column | None = None) -> DataFrame:
    """(lang, h, sent_no, morphs): padded marked morphemes of each sentence; splits has one row per token with tok_no."""
    m = G.morphemes() if extra is None else extra
    each = splits.groupBy("lang", "h", "sent_no").agg(F.array_sort(F.collect_list(F.struct("tok_no", m.alias("m")))).alias("t"))
    return each.select("lang", "h", "sent_no", F.concat(F.array(F.lit(PAD), F.lit(PAD)), F.flatten(F.transform("t", lambda x: x.m))).alias("morphs"))


def stream_of(cut: DataFrame, *by: str) -> DataFrame:
    """`stream` of sentences with their splits as an array of texts (`decode.sentences`); nothing is sent on."""
    return cut.select("lang", *by, "h", "sent_no", F.split(F.concat_ws(" ", F.lit(PAD), F.lit(PAD), "splits"), " ").alias("morphs"))


def count(streams: DataFrame, *by: str) -> DataFrame:
    """c3: (lang, [by], a, b, m, n)."""
    steps = F.transform(F.sequence(F.lit(3), F.size("morphs")), lambda i: F.struct(F.element_at("morphs", i - 2).alias("a"), F.element_at("morphs", i - 1).alias("b"), F.element_at("morphs", i).alias("m")))
    return streams.where(F.size("morphs") > 2).select("lang", *by, F.inline(steps)).groupBy("lang", *by, "a", "b", "m").agg(F.count("*").alias("n"))


def lower(c3: DataFrame) -> dict[str, DataFrame]:
    """h2(a, b), c2(b, m), h1(b), c1(m) and total per language."""
    return {
        "h2": c3.groupBy("lang", "a", "b").agg(F.sum("n").alias("h2")),
        "c2": c3.groupBy("lang", "b", "m").agg(F.sum("n").alias("c2")),
        "h1": c3.groupBy("lang", "b").agg(F.sum("n").alias("h1")),
        "c1": c3.groupBy("lang", "m").agg(F.sum("n").alias("c1")),
        "total": c3.groupBy("lang").agg(F.sum("n").alias("total")),
    }


def widened(c3: DataFrame) -> DataFrame:
    """c3 with all lower counts of each row."""
    t = lower(c3)
    return c3.join(t["h2"], ["lang", "a", "b"]).join(t["c2"], ["lang", "b", "m"]).join(t["h1"], ["lang", "b"]).join(t["c1"], ["lang", "m"]).join(F.broadcast(t["total"]), "lang")


def relative(c3: DataFrame) -> DataFrame:
    """Maximum-likelihood p3, p2, p1 of each seen trigram."""
    return widened(c3).select("lang", "a", "b", "m", "n", (F.col("n") / F.col("h2")).alias("p3"), (F.col("c2") / F.col("h1")).alias("p2"), (F.col("c1") / F.col("total")).alias("p1"))


def with_unknown(c3: DataFrame, streams: DataFrame, mode: str = "hapax") -> DataFrame:
    """c3 with statistics of the unknown class: trigrams of a second pass that reads once-seen stems as <unk> ('hapax'), or one unknown per known history ('reserve')."""
    if mode == "reserve":
        return c3.unionByName(c3.select("lang", "a", "b").distinct().select("lang", "a", "b", F.lit(UNKNOWN).alias("m"), F.lit(1).cast("long").alias("n")))
    stem = ~(F.col("m").endswith("#") | F.col("m").startswith("+"))
    once = c3.where(stem).groupBy("lang", "m").agg(F.sum("n").alias("n")).where("n = 1").select("lang", "m")
    each = streams.select("lang", "h", "sent_no", F.posexplode("morphs").alias("i", "m"))
    read = each.join(once.withColumn("hapax", F.lit(True)), ["lang", "m"], "left").withColumn("m", F.when(F.col("hapax"), UNKNOWN).otherwise(F.col("m")))
    again = read.groupBy("lang", "h", "sent_no").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "m"))), lambda x: x.m).alias("morphs"))
    unknown = count(again).where(F.lit(UNKNOWN).isin(F.col("a"), F.col("b"), F.col("m")))
    return c3.unionByName(unknown).groupBy("lang", "a", "b", "m").agg(F.sum("n").alias("n"))


def _left_out(n: str, d: str) -> Column:
    return F.when(F.col(d) > 1, (F.col(n) - 1) / (F.col(d) - 1)).otherwise(0.0)


def leave_one_out(c3: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(lang, [bucket], l1, l2, l3): each trigram votes with its count for the order whose ratio without one occurrence is largest, ties for the higher order."""
    votes = widened(c3).withColumns({"r3": _left_out("n", "h2"), "r2": _left_out("c2", "h1"), "r1": _left_out("c1", "total")})
    order = F.when((F.col("r3") >= F.col("r2")) & (F.col("r3") >= F.col("r1")), 3).when(F.col("r2") >= F.col("r1"), 2).otherwise(1)
    votes = votes.withColumns({"order": order, "bucket": bucket(F.col("h2"))})
    share = lambda k: (F.sum(F.when(F.col("order") == k, F.col("n")).otherwise(0)) / F.sum("n")).alias(f"l{k}")
    return votes.groupBy("lang", *(by or [])).agg(share(1), share(2), share(3))


def arrays(c3: DataFrame) -> dict[str, tuple]:
    """Per language: names, and the numbers of a, b and m in them and n as arrays. For counts that one process can hold."""
    found, out = c3.select("lang", "a", "b", "m", "n").toArrow(), {}
    for lang in found["lang"].unique().to_pylist():
        own = found.filter(pc.equal(found["lang"], lang))
        texts = pa.chunked_array([*own["a"].chunks, *own["b"].chunks, *own["m"].chunks], own["a"].type).combine_chunks().dictionary_encode()
        if isinstance(texts, pa.ChunkedArray):
            texts = texts.combine_chunks()
        out[lang] = texts.dictionary.to_pylist(), *np.split(texts.indices.to_numpy().astype(np.int32), 3), own["n"].to_numpy()
    return out


def left_out(names: list[str], a: np.ndarray, b: np.ndarray, m: np.ndarray, n: np.ndarray) -> tuple[float, float, float]:
    """The weights of `leave_one_out` from `arrays`."""
    v, (a, b, m) = len(names), (x.astype(np.int64) for x in (a, b, m))

    def over(key: np.ndarray) -> np.ndarray:
        each, of = np.unique(key, return_inverse=True)
        total = np.bincount(of, n, len(each))[of]
        return total

    def ratio(count: np.ndarray, total: np.ndarray) -> np.ndarray:
        return np.where(total > 1, (count - 1) / np.maximum(total - 1, 1), 0.0)

    r3, r2, r1 = ratio(n, over(a * v + b)), ratio(over(b * v + m), over(b)), ratio(over(m), np.full(len(n), float(n.sum())))
    order = np.where((r3 >= r2) & (r3 >= r1), 3, np.where(r2 >= r1, 2, 1))
    return tuple(int(n[order == k].sum()) / int(n.sum()) for k in (1, 2, 3))


def bucket(h2: Column) -> Column:
    out = F.lit(0)
    for i, edge in enumerate(BUCKET_EDGES, 1):
        out = F.when(h2 >= edge, i).otherwise(out)
    return out


def em(c3: DataFrame, heldout: DataFrame, iters: int = 20, tol: float = 1e-6) -> tuple[dict[str, tuple[float, float, float]], list[dict[str, float]]]:
    """Weights by expectation-maximisation on held-out trigrams (as c3), per language, and the log-likelihoods on the way. Four numbers per language reach the driver per iteration."""
    t = lower(c3)
    w = heldout.join(c3.withColumnRenamed("n", "c3"), ["lang", "a", "b", "m"], "left").join(t["h2"], ["lang", "a", "b"], "left").join(t["c2"], ["lang", "b", "m"], "left").join(t["h1"], ["lang", "b"], "left").join(t["c1"], ["lang", "m"], "left").join(F.broadcast(t["total"]), "lang")
    zero = F.lit(0.0)
    seen = w.select("lang", "n", F.coalesce(F.col("c3") / F.col("h2"), zero).alias("p3"), F.coalesce(F.col("c2") / F.col("h1"), zero).alias("p2"), F.coalesce(F.col("c1") / F.col("total"), zero).alias("p1")).where("p1 > 0").cache()
    langs = [r["lang"] for r in seen.select("lang").distinct().collect()]
    weights, path = {g: (1 / 3, 1 / 3, 1 / 3) for g in langs}, []
    for _ in range(iters):
        table = seen.sparkSession.createDataFrame([(g, *v) for g, v in weights.items()], "lang string, l1 double, l2 double, l3 double")
        terms = [F.col(f"l{k}") * F.col(f"p{k}") for k in (1, 2, 3)]
        total = terms[0] + terms[1] + terms[2]
        rows = seen.join(F.broadcast(table), "lang").groupBy("lang").agg(*[F.sum(F.col("n") * x / total).alias(f"s{k}") for k, x in enumerate(terms, 1)], F.sum(F.col("n") * F.log(total)).alias("ll")).collect()
        path.append({r["lang"]: r["ll"] for r in rows})
        weights = {r["lang"]: tuple(r[f"s{k}"] / (r["s1"] + r["s2"] + r["s3"]) for k in (1, 2, 3)) for r in rows}
        if len(path) > 1 and all(abs(path[-1][g] - path[-2][g]) <= tol * abs(path[-2][g]) for g in langs):
            break
    seen.unpersist()
    return weights, path


def mixed(h2: Column, h1: Column, p3: Column, p2: Column, p1: Column, l1: Column, l2: Column, l3: Column) -> Column:
    """The mixture; the weight of an order whose history was never seen is shared out over the lower ones in proportion."""
    lower_two = F.when(h1.isNotNull() & (h1 > 0), F.when(l1 + l2 > 0, (l2 * p2 + l1 * p1) / (l1 + l2)).otherwise(p1)).otherwise(p1)
    return F.when(h2.isNotNull() & (h2 > 0), l3 * p3 + F.when(h1.isNotNull() & (h1 > 0), l2 * p2 + l1 * p1).otherwise((l1 + l2) * p1)).otherwise(lower_two)


def scored(events: DataFrame, c3: DataFrame, weights: DataFrame, floor: bool = True) -> DataFrame:
    """events (lang, a, b, m, ...) with p, the mixture probability; a morpheme without count gets the unigram floor."""
    t = lower(c3)
    size = c3.select("lang", "m").distinct().groupBy("lang").agg(F.count("*").alias("v"))
    e = events.join(c3.withColumnRenamed("n", "c3"), ["lang", "a", "b", "m"], "left").join(t["h2"], ["lang", "a", "b"], "left").join(t["c2"], ["lang", "b", "m"], "left").join(t["h1"], ["lang", "b"], "left").join(t["c1"], ["lang", "m"], "left")
    e = e.join(F.broadcast(t["total"]), "lang").join(F.broadcast(size), "lang").join(F.broadcast(weights), "lang")
    p1 = F.coalesce(F.col("c1") / F.col("total"), (1 / (F.col("total") + F.col("v"))) if floor else F.lit(0.0))
    p = mixed(F.col("h2"), F.col("h1"), F.coalesce(F.col("c3") / F.col("h2"), F.lit(0.0)), F.coalesce(F.col("c2") / F.col("h1"), F.lit(0.0)), p1, F.col("l1"), F.col("l2"), F.col("l3"))
    return e.withColumn("p", p).drop("c3", "h2", "c2", "h1", "c1", "total", "v", "l1", "l2", "l3")


def prune(c3: DataFrame, least: int) -> DataFrame:
    return c3.where(F.col("n") >= least)


def vocabulary(c3: DataFrame) -> DataFrame:
    """(lang, m) of all predicted morphemes but the unknown class."""
    return c3.select("lang", "m").where(F.col("m") != UNKNOWN).distinct()


def isolated(cands: DataFrame, c3: DataFrame, weights: DataFrame, fraction: float = FRACTION) -> DataFrame:
    """Scores of candidates on their own (history: two pads): lang, word, prefixes, stem, suffixes, split, n_morphs, score."""
    known = vocabulary(c3).withColumnRenamed("m", "stem").withColumn("known", F.lit(True))
    c = cands.join(known, ["lang", "stem"], "left").withColumn("known", F.coalesce("known", F.lit(False)))
    read = F.concat(F.transform("prefixes", lambda p: F.concat(p, F.lit("#"))), F.array(F.when(F.col("known"), F.col("stem")).otherwise(UNKNOWN)), F.transform("suffixes", lambda s: F.concat(F.lit("+"), s)))
    c = c.withColumns({"split": G.render(), "n_morphs": F.size("prefixes") + F.size("suffixes") + 1, "morphs": F.concat(F.array(F.lit(PAD), F.lit(PAD)), read)})
    steps = F.transform(F.sequence(F.lit(3), F.size("morphs")), lambda i: F.struct(F.element_at("morphs", i - 2).alias("a"), F.element_at("morphs", i - 1).alias("b"), F.element_at("morphs", i).alias("m")))
    events = c.select("lang", F.inline(steps)).distinct()
    table = scored(events, c3, weights).select("lang", "a", "b", "m", F.log("p").alias("lp"))
    each = c.select("lang", "word", "split", F.inline(steps)).join(table, ["lang", "a", "b", "m"]).groupBy("lang", "word", "split").agg(F.sum("lp").alias("lp"))
    out = c.join(each, ["lang", "word", "split"])
    return out.select("lang", "word", "prefixes", "stem", "suffixes", "split", "n_morphs", "known", F.round(F.col("lp") + F.when(F.col("known"), 0.0).otherwise(math.log(fraction)), 6).alias("score"))


def best(scored_: DataFrame, k: int = 1) -> DataFrame:
    """The k best splits of each word: by score, then fewer morphemes, then text."""
    order = Window.partitionBy("lang", "word").orderBy(F.desc("score"), "n_morphs", "split")
    return scored_.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
