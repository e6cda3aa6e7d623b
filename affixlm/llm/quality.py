"""Quality classifier with hierarchical empirical Bayes over sites.

1. Document evidence: a logistic model over surface features of the whole text. It is fitted on at most FIT_ROWS labelled documents (those first in hash order of their id).
2. Sites: the mean probability of each host and of each path below it, from grouped sums over all documents. A host is shrunk toward the global mean and a path toward its
   host, each with the strength (in pseudo-documents) that the spread between hosts, or between paths of a host, supports by the method of moments: sparse sites stay near their prior.
3. A document's own part is taken out of its site's sums; its log-odds are its evidence plus the shift from the global to the path's prior.

Defined cases: null or empty text has all features zero but a flag; null host or path is a site of its own; labels that are null, or of ids that are not there, are ignored, several labels of an id
are averaged; without labels of both classes everything is kept; repeated rows get equal results."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, small

FIT_ROWS = 20_000
_UPPER, _DIGITS, _BREAKS = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t\n\r\x0b\f"
_MARKS = (b"!", b"?", b"|", b"*", b"#", b"$%&@^~", b"<>[]{}=/\\_", b",.;:")


def features(text: bytes) -> list[float]:
    n = len(text)
    if not n:
        return [1.0] + [0.0] * (9 + len(_MARKS))
    share = lambda chars: math.sqrt((n - len(text.translate(None, chars))) / n)
    words, lines = text.split(), text.split(b"\n")
    w = max(len(words), 1)
    plain = sum(map(bytes.isalpha, words)) / w
    return [0.0, math.log1p(n) / 10, math.log1p(w) / 10, min(n / w, 40) / 10, share(_UPPER), share(_DIGITS), share(_BREAKS), len(set(lines)) / len(lines), len(set(words)) / w, plain, *map(share, _MARKS)]


def _texts(column: pa.Array):
    return ((x.as_py() or "").encode() for x in column)


@F.arrow_udf(T.ArrayType(T.DoubleType()))
def feature_array(text: pa.Array) -> pa.Array:
    return pa.array([features(t) for t in _texts(text)], pa.list_(pa.float64()))


def fit(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, rows: int = FIT_ROWS, ridge: float = 1.0) -> list[float]:
    """Weights, last the intercept, on raw features; all zero and a high intercept without two classes."""
    marked = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias("__id")).agg(F.avg(F.col(label_col)).alias("__y"))
    sample = marked.orderBy(F.xxhash64("__id"), "__id").limit(rows)
    met = docs.select(F.col(id_col).cast("long").alias("__id"), F.col(text_col).alias("__t")).join(F.broadcast(sample), "__id")
    got = met.select("__id", "__y", feature_array("__t").alias("f")).groupBy("__id", "__y").agg(F.max("f").alias("f")).orderBy("__id").toArrow()
    y = np.array(got["__y"].to_pylist(), float)
    if not len(y) or y.min() >= 0.5 or y.max() < 0.5:
        return [0.0] * (10 + len(_MARKS)) + [30.0]
    x = np.array(got["f"].to_pylist(), float)
    mean, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-9)
    z = np.c_[(x - mean) / scale, np.ones(len(x))]
    w, keep = np.zeros(z.shape[1]), np.r_[np.full(x.shape[1], ridge), 0]
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p) + 1e-9)[:, None]).T @ z + np.diag(keep + 1e-9), z.T @ (y - p) - keep * w)
        w += np.clip(step, -4, 4)
        if np.abs(step).max() < 1e-8:
            break
    return [*(w[:-1] / scale), w[-1] - float((w[:-1] * mean / scale).sum())]


def evidence(weights: list[float]):
    """Arrow UDF: log-odds of a text."""
    w, b = np.array(weights[:-1]), weights[-1]

    @F.arrow_udf(T.DoubleType())
    def log_odds(text: pa.Array) -> pa.Array:
        return pa.array([float(np.clip(w @ np.array(features(t)) + b, -30, 30)) for t in _texts(text)], pa.float64())

    return log_odds


def _chance(x: Column) -> Column:
    return 1 / (1 + F.exp(-x))


def _odds(p: Column) -> Column:
    held = F.greatest(F.least(p, F.lit(1 - 1e-6)), F.lit(1e-6))
    return F.log(held / (1 - held))


def _strength(mean: float, within: float, between: float) -> float:
    """Pseudo-documents of a prior: large where groups differ no more than chance makes them."""
    spread = max(between - within, 1e-9)
    return float(min(max(mean * (1 - mean) / spread - 1, 1.0), 1e6))


def sites(scored: DataFrame) -> tuple[DataFrame, float, float, float]:
    """scored: (host, path, p). (host, path, n, s, host_n, host_s) per path; global mean; strengths of the host and the path prior."""
    paths = scored.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("p").alias("s"), F.sum(F.col("p") * F.col("p")).alias("q"))
    hosts = paths.groupBy("host").agg(F.sum("n").alias("host_n"), F.sum("s").alias("host_s"), F.sum("q").alias("host_q"))
    both = cut(paths.join(hosts, "host"))
    total = both.agg(F.sum("n"), F.sum("s")).first()
    mean = (total[1] or 0.0) / max(total[0] or 0, 1)

    def moments(n: str, s: str, q: str, centre: Column, rows: DataFrame) -> tuple[float, float]:
        own = F.col(s) / F.col(n)
        spread = F.when(F.col(n) > 1, F.greatest(F.col(q) / F.col(n) - own * own, F.lit(0.0)) / (F.col(n) - 1))
        found = rows.where(F.col(n) > 1).agg(F.avg(spread), F.avg((own - centre) * (own - centre))).first()
        return found[0] or 0.0, found[1] or 0.0

    one = both.select("host", "host_n", "host_s", "host_q").distinct()
    host = _strength(mean, *moments("host_n", "host_s", "host_q", F.lit(mean), one))
    path = _strength(mean, *moments("n", "s", "q", F.col("host_s") / F.col("host_n"), both))
    return both.select("host", "path", "n", "s", "host_n", "host_s"), mean, host, path


def posterior(log_odds: Column, mean: float, host: float, path: float) -> tuple[Column, Column, Column]:
    """Host mean, path mean and probability of a row with the columns of `sites`, its own part left out of both means."""
    p = _chance(log_odds)
    at_host = (host * mean + F.col("host_s") - p) / (host + F.col("host_n") - 1)
    at_path = (path * at_host + F.col("s") - p) / (path + F.col("n") - 1)
    return at_host, at_path, _chance(log_odds + _odds(at_path) - _odds(F.lit(mean)))


def _keys(docs: DataFrame, host_col: str, path_col: str | None) -> list[Column]:
    path = F.coalesce(F.col(path_col).cast("string"), F.lit("")) if path_col else F.lit("")
    return [F.coalesce(F.col(host_col).cast("string"), F.lit("")).alias("host"), path.alias("path")]


def _judged(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, host_col: str, path_col: str | None) -> DataFrame:
    """(id, h, p_text, host_mean, path_mean, p_quality, kept) for each row; h is a hash of the row's text and site. Only these narrow columns are written, so no text is moved."""
    judge = evidence(fit(docs, labels, id_col, text_col, label_col))
    scored = cut(docs.select(F.col(id_col).alias("id"), *_keys(docs, host_col, path_col), _row_hash(docs, text_col, host_col, path_col).alias("h"), judge(F.col(text_col)).alias("x")))
    table, *numbers = sites(scored.select("host", "path", _chance(F.col("x")).alias("p")))
    at_host, at_path, p = posterior(F.col("x"), *numbers)
    known = scored.join(small(table, "48 + length(host) + length(path)"), ["host", "path"])
    return known.select("id", "h", _chance(F.col("x")).alias("p_text"), at_host.alias("host_mean"), at_path.alias("path_mean"), p.alias("p_quality"), (p >= 0.5).alias("kept"))


def _row_hash(docs: DataFrame, text_col: str, host_col: str, path_col: str | None) -> Column:
    return F.xxhash64(F.coalesce(F.col(text_col), F.lit("")), *_keys(docs, host_col, path_col))


def classify(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", host_col: str = "source", path_col: str | None = "lang") -> DataFrame:
    """(id_col, p_text, host_mean, path_mean, p_quality, kept) for each row."""
    return _judged(docs, labels, id_col, text_col, label_col, host_col, path_col).drop("h").withColumnRenamed("id", id_col)


def keep_good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", host_col: str = "source", path_col: str | None = "lang") -> DataFrame:
    """The rows of docs that the classifier keeps: those without a rejected (id, hash), so whole rows meet no Python."""
    gone = _judged(docs, labels, id_col, text_col, label_col, host_col, path_col).where("NOT kept").select(F.col("id").alias("__id"), F.col("h").alias("__h")).distinct()
    same = F.col(id_col).eqNullSafe(F.col("__id")) & (_row_hash(docs, text_col, host_col, path_col) == F.col("__h"))
    return docs.join(small(cut(gone), "24 + coalesce(length(string(__id)), 0)"), same, "left_anti")


def with_site(pages: DataFrame, url_col: str = "url", host: str = "host", path: str = "path") -> DataFrame:
    """pages with the host of its URL ('www.' and port dropped, lower case) and the first part of its path; null without a host."""
    got = F.lower(F.try_parse_url(F.col(url_col), F.lit("HOST")))
    return pages.withColumns({host: F.regexp_replace(got, r"^www\.", ""), path: F.when(got.isNotNull(), F.regexp_extract(F.coalesce(F.try_parse_url(F.col(url_col), F.lit("PATH")), F.lit("")), "^/*([^/]*)", 1))})
