"""Connected components by alternating star contraction on an edge table; nothing is gathered on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("hi", "lo"))).first())


def _large(edges: DataFrame) -> DataFrame:
    """Every neighbour above u is hung on the least of u and its neighbours."""
    both = edges.select(F.col("hi").alias("u"), F.col("lo").alias("v")).union(edges.select(F.col("lo"), F.col("hi")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).where("hi <> lo").distinct()


def _small(edges: DataFrame) -> DataFrame:
    """Every node and its neighbours below are hung on the least of those."""
    least = edges.groupBy("hi").agg(F.min("lo").alias("m"))
    side = edges.join(least, "hi").where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
    return side.union(least.select("hi", F.col("m").alias("lo"))).distinct()


def components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """(node, component): the least node id reachable, for each node that an edge touches. Null ends and loops are ignored.

    The number of rounds is logarithmic; each round works on partial minima, so a hub costs one row a partition,
    and adaptive execution splits the hub's side of the joins."""
    now = cut(edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")).distinct())
    mark = _mark(now)
    while mark[0]:
        after = cut(_small(_large(now)))
        was, mark, now = mark, _mark(after), after
        if mark == was:
            break
    tree = now.groupBy("hi").agg(F.min("lo").alias("component"))
    return tree.select(F.col("hi").alias("node"), "component").union(tree.select("component", "component").distinct())
