"""Relational operators around the methods: containment, as-of, interval and cube forms that avoid theta joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof(left: DataFrame, right: DataFrame, left_ts: str, right_ts: str, by: list[str], take: list[str]) -> DataFrame:
    """left with the columns `take` of the latest right row of the same key that is not after it; null without one. A union and one ordered window, no range join."""
    l = left.select(*[F.col(b) for b in by], F.col(left_ts).alias("__t"), F.lit(1).alias("__o"), F.struct(*left.columns).alias("__l"), F.lit(None).cast(right.select(F.struct(*take).alias("x")).schema["x"].dataType).alias("__r"))
    r = right.select(*[F.col(b) for b in by], F.col(right_ts).alias("__t"), F.lit(0).alias("__o"), F.lit(None).cast(left.select(F.struct(*left.columns).alias("x")).schema["x"].dataType).alias("__l"), F.struct(*take).alias("__r"))
    order = Window.partitionBy(*by).orderBy("__t", "__o").rowsBetween(Window.unboundedPreceding, 0)
    met = l.unionByName(r).withColumn("__r", F.last("__r", ignorenulls=True).over(order)).where("__o = 1")
    return met.select("__l.*", *[F.col("__r")[c].alias(c) for c in take])


def span_join(points: DataFrame, spans: DataFrame, key: str, at: str, start: str, end: str, width: int = 1024) -> DataFrame:
    """points within [start, end) of a span of the same key: an equality on key and offset bin, then the range."""
    binned = spans.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor((F.col(end) - 1) / width)))).where(F.col(start) < F.col(end))
    return points.withColumn("__bin", F.floor(F.col(at) / width)).join(binned, [key, "__bin"]).where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("__bin")


def interval_join(a: DataFrame, b: DataFrame, a_ts: str, b_ts: str, days: int) -> DataFrame:
    """Pairs with b_ts within [a_ts, a_ts + days): equality on day buckets, then the exact bounds."""
    near = b.withColumn("__day", F.to_date(b_ts))
    each = a.withColumn("__day", F.explode(F.sequence(F.to_date(a_ts), F.date_add(F.to_date(a_ts), days))))
    return each.join(near, "__day").where((F.col(b_ts) >= F.col(a_ts)) & (F.col(b_ts) < F.col(a_ts) + F.make_dt_interval(F.lit(days)))).drop("__day")


def cube_errors(errors: DataFrame, dims: list[str]) -> DataFrame:
    """Error rates over all subsets of dims; rates come from sums and are never averaged."""
    return errors.cube(*dims).agg(F.grouping_id().alias("gid"), F.sum("wrong").alias("errors"), F.count("*").alias("tokens")).withColumn("wer", F.round(100 * F.col("errors") / F.col("tokens"), 6))


def topk(df: DataFrame, by: list[str], k: int, order: list[Column]) -> DataFrame:
    """k rows per group; the rank filter is pushed below the exchange."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)


def zipf(types: DataFrame) -> DataFrame:
    """(lang, word, n, rank, share): running share of tokens by falling frequency."""
    order = Window.partitionBy("lang").orderBy(F.desc("n"), "word")
    total = F.sum("n").over(Window.partitionBy("lang"))
    return types.select("lang", "word", "n", F.row_number().over(order).alias("rank"), F.round(F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, 0)) / total, 6).alias("share"))
