"""Packing by optimal length buckets.

The global histogram has one row for each length that occurs, at most the root of twice the words of the corpus. A dynamic program over it chooses the bucket bounds that
minimise padding (divide and conquer over its monotone split points). Inside each bucket, batches hold as many padded documents as the token budget allows; batch
numbers come from a two-level prefix sum (hash shards, then rows within a shard), so no bucket meets in one task and only the last batch of a bucket is short.

Defined cases: null or empty text has length 1 (the end mark alone); a document longer than the budget is a batch of its own; ties go by id; an empty table gives no rows; extra columns can be carried."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, small

BUCKETS, BUDGET, SHARD_ROWS = 16, 65_536, 5_000


def word_length(text_col: str) -> Column:
    """Words and an end mark."""
    return F.coalesce(F.regexp_count(F.col(text_col), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long") + 1


def bounds(lengths: np.ndarray, counts: np.ndarray, sums: np.ndarray, buckets: int) -> list[int]:
    """Upper bounds of at most `buckets` buckets with the least sum of count * bound - length. lengths ascend; the last bound is the last length."""
    m = len(lengths)
    if not m:
        return []
    c, s = np.r_[0.0, np.cumsum(counts, dtype=float)], np.r_[0.0, np.cumsum(sums, dtype=float)]
    cost = lambda a, b: lengths[b - 1] * (c[b] - c[a]) - (s[b] - s[a])  # noqa: E731  rows a..b-1 in one bucket
    best = np.array([0.0, *(cost(0, b) for b in range(1, m + 1))])
    cuts = [np.zeros(m + 1, int)]
    for _ in range(1, min(buckets, m)):
        after, at = best.copy(), np.zeros(m + 1, int)
        todo = [(1, m, 0, m)]
        while todo:
            lo, hi, a, z = todo.pop()
            if lo > hi:
                continue
            b = (lo + hi) // 2
            k = np.arange(a, min(z, b - 1) + 1)
            total = best[k] + cost(k, b)
            i = int(total.argmin())
            after[b], at[b] = total[i], k[i]
            todo += [(lo, b - 1, a, k[i]), (b + 1, hi, k[i], z)]
        best = after
        cuts.append(at)
    out, b = [], m
    for at in reversed(cuts):
        if b <= 0:
            break
        out.append(int(lengths[b - 1]))
        b = int(at[b])
    return sorted(out)


def histogram(lengths: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """lengths: (n). The lengths that occur, ascending, and how often each does."""
    got = lengths.groupBy("n").agg(F.count("*").alias("c")).orderBy("n").toArrow()
    return got["n"].to_numpy().astype(np.int64), got["c"].to_numpy().astype(np.int64)


def choose_bounds(lengths: DataFrame, buckets: int = BUCKETS) -> list[int]:
    """lengths: (n). Only the histogram reaches the driver."""
    n, c = histogram(lengths)
    return bounds(n, c, n * c, buckets)


def _bucket(n: Column, chosen: list[int]) -> Column:
    """The least bound that is at least n."""
    out = F.lit(chosen[-1] if chosen else 1).cast("long")
    for b in reversed(chosen[:-1]):
        out = F.when(n <= b, F.lit(b).cast("long")).otherwise(out)
    return out


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: Column | None = None, buckets: int = BUCKETS, budget: int = BUDGET, carry: list[str] | None = None) -> DataFrame:
    """(id_col, n_tokens, bucket, batch, slot, padding, and carry) for each row; bucket = its length bound, (bucket, batch) names a batch.

    Lengths are written first, without texts; with carry they are counted once more, when the texts move to their shards."""
    own = (word_length(text_col) if length is None else length.cast("long")).alias("n")
    narrow = cut(docs.select(F.col(id_col).alias("id"), own))
    lengths, rows_of = histogram(narrow.select("n"))
    chosen = bounds(lengths, rows_of, lengths * rows_of, buckets)
    counts = {b: int(rows_of[(lengths > a) & (lengths <= b)].sum()) for a, b in zip([0, *chosen], chosen)}  # noqa: B905
    split = F.lit(1)
    for b, c in counts.items():
        split = F.when(F.col("bucket") == b, -(-c // SHARD_ROWS)).otherwise(split)

    def placed(rows: DataFrame) -> DataFrame:
        return rows.withColumn("bucket", _bucket(F.col("n"), chosen)).withColumn("shard", F.pmod(F.xxhash64("id", "n"), split).cast("int"))

    each = placed(narrow).groupBy("bucket", "shard").agg(F.count("*").alias("c"))
    before = Window.partitionBy("bucket").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    offsets = small(cut(each.select("bucket", "shard", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("offset"))), 24)
    rows = narrow if not carry else docs.select(F.col(id_col).alias("id"), own, *[F.col(c).alias(f"__c_{c}") for c in carry])
    order = Window.partitionBy("bucket", "shard").orderBy("n", "id")
    place = placed(rows).withColumn("row", F.row_number().over(order)).join(offsets, ["bucket", "shard"], "left").withColumn("place", F.col("offset") + F.col("row") - 1)
    room = F.greatest(F.floor(F.lit(budget) / F.col("bucket")), F.lit(1)).cast("long")
    return place.select(F.col("id").alias(id_col), F.col("n").alias("n_tokens"), "bucket", F.floor(F.col("place") / room).cast("long").alias("batch"), (F.col("place") % room).cast("long").alias("slot"), (F.col("bucket") - F.col("n")).alias("padding"), *[F.col(f"__c_{c}").alias(c) for c in carry or []])
