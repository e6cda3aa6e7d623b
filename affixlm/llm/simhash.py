"""SimHash fingerprints of 128 bits, by DataFrame functions only.

Terms are the runs of five words of a text (with fewer words, the whole sequence), each weighted by how often it occurs. Every
occurrence votes for or against each bit with the bits of two 64-bit hashes; a bit is set if more than half of the votes are for it.
Several counters share one long; a text has fewer than 2^31 words, so they can't overflow.

Search: fingerprints within a Hamming radius r agree in at least m - r of m equal blocks, so for each choice of m - r blocks a table keyed by
those blocks alone finds every pair (C(m, r) tables). Equal fingerprints are collapsed before the tables are joined, a pair counts only in the
first table where it meets (no pass to remove repeats), and the rows of each key are dealt over a few parts, so that hot blocks are shared out.

Defined cases: null text counts as empty; a text without words has the zero fingerprint; a null id is an id like others (it sorts first);
rows that repeat an id are rows of their own, ordered by text. Extra columns are ignored."""

from __future__ import annotations

import itertools

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, number

SIZE, BITS = 5, 128
#: Documents a range bucket should hold, and the most buckets (bounds that one literal array holds).
BUCKET_ROWS, MOST_BUCKETS = 1000, 1 << 16
#: Terms that eight 8-bit counters in a signed long can count.
BLOCK = 127
#: Hamming radius and equal blocks of the search; parts that the rows of a block key are dealt over.
RADIUS, BLOCKS, SALTS = 6, 8, 8


def word_hashes(text: Column) -> Column:
    return F.transform(F.array_remove(F.split(text, r"[\x20\x09-\x0D]+"), ""), lambda w: F.xxhash64(w))


def terms(h: Column, size: int = SIZE) -> Column:
    """Hash of each term occurrence; h must be a column, not an expression, as each term refers to it."""
    runs = F.transform(F.sequence(F.lit(1), F.size(h) - (size - 1)), lambda i: F.xxhash64(F.slice(h, i, size)))
    return F.when(F.size(h) >= size, runs).when(F.size(h) > 0, F.array(F.xxhash64(h, F.lit(size)))).otherwise(F.array().cast("array<bigint>"))


def votes(df: DataFrame, keys: list[str], text: str, size: int = SIZE) -> DataFrame:
    """df grouped by keys with the halves f1, f2 of the fingerprint. Partial sums meet before any exchange.

    Votes are first counted in blocks of 127 terms, eight 8-bit counters in a long, then in 32-bit counters, two in a long."""
    hashed = df.select(*keys, word_hashes(F.col(text)).alias("__w"))
    each = hashed.select(*keys, F.posexplode_outer(terms(F.col("__w"), size)).alias("__at", "__h")).withColumns({"__g": F.when(F.col("__h").isNotNull(), F.xxhash64("__h", F.lit(1))), "__b": F.floor(F.col("__at") / BLOCK).cast("int")})
    ones = F.lit(0x0101010101010101)
    blocks = each.groupBy(*keys, "__b").agg(F.count("__h").alias("__n"), *[F.sum(F.shiftright(c, i).bitwiseAND(ones)).alias(f"{c}{i}") for c in ("__h", "__g") for i in range(8)])
    pair = F.lit(0x000000FF000000FF)
    wide = [F.sum(F.shiftrightunsigned(f"{c}{i}", 8 * k).bitwiseAND(pair)).alias(f"{c}{i + 8 * k}") for c in ("__h", "__g") for i in range(8) for k in range(4)]
    got = blocks.groupBy(*keys).agg(F.sum("__n").alias("__n"), *wide)

    def half(c: str) -> Column:
        low = [F.when(F.col(f"{c}{i}").bitwiseAND(F.lit(0xFFFFFFFF)) * 2 > F.col("__n"), F.lit(1 << i)).otherwise(0) for i in range(32)]
        high = [F.when(F.shiftrightunsigned(f"{c}{i}", 32) * 2 > F.col("__n"), F.lit(int(np.int64(np.uint64(1 << (i + 32)).view(np.int64))))).otherwise(0) for i in range(32)]
        out = F.lit(0).cast("long")
        for bit in low + high:
            out = out.bitwiseOR(bit)
        return out

    return got.select(*keys, half("__h").alias("f1"), half("__g").alias("f2"))


def hexed(f1: Column, f2: Column) -> Column:
    return F.lower(F.concat(F.lpad(F.hex(f1), 16, "0"), F.lpad(F.hex(f2), 16, "0")))


def distance(f1, f2, g1, g2) -> Column:
    return F.bit_count(F.col(f1).bitwiseXOR(F.col(g1))) + F.bit_count(F.col(f2).bitwiseXOR(F.col(g2)))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, fingerprint, f1, f2) for each distinct (id, text)."""
    rows = docs.select(F.col(id_col).alias("__id"), F.coalesce(text_col, F.lit("")).alias("__t")).withColumn("__x", F.xxhash64("__t", F.length("__t")))
    # repeated rows multiply all votes alike, which leaves each majority as it is
    return votes(rows, ["__id", "__x"], "__t").select(F.col("__id").alias(id_col), hexed(F.col("f1"), F.col("f2")).alias("fingerprint"), "f1", "f2")


def block_keys(f1: Column, f2: Column, radius: int, blocks: int) -> Column:
    """One key for each choice of blocks - radius blocks out of `blocks` equal ones."""
    width, keys = BITS // blocks, []
    for k, chosen in enumerate(itertools.combinations(range(blocks), blocks - radius)):
        mask = sum(((1 << width) - 1) << (b * width) for b in chosen)
        parts = [F.lit(int(np.uint64(m).view(np.int64))) for m in (mask & (2**64 - 1), mask >> 64)]
        keys.append(F.xxhash64(F.lit(k), f1.bitwiseAND(parts[0]), f2.bitwiseAND(parts[1])))
    return F.array(*keys)


def _first_table(k: Column, a: Column, b: Column, radius: int, blocks: int) -> Column:
    """Whether table k is the first in which two fingerprints meet, a and b being the differing bits of their halves: a pair counts in one table only."""
    width = BITS // blocks
    half = blocks // 2
    same = [((a if i < half else b).bitwiseAND(F.lit(int(np.int64(np.uint64(((1 << width) - 1) << (i % half * width)).view(np.int64))))) == 0).cast("int") for i in range(blocks)]
    agree = sum((c * (1 << i) for i, c in enumerate(same)), F.lit(0))
    tables = F.lit(np.array([sum(1 << i for i in chosen) for chosen in itertools.combinations(range(blocks), blocks - radius)], dtype=np.int32))
    return F.array_position(F.transform(tables, lambda t: t.bitwiseAND(agree) == t), F.lit(True)) == k + 1


def within(queries: DataFrame, index: DataFrame, radius: int = RADIUS, blocks: int = BLOCKS) -> DataFrame:
    """(q1, q2, x1, x2, n, hamming): each distinct fingerprint of queries with each one of index within radius, once; n rows of index have it.

    Every key is dealt over SALTS parts by the fingerprint of the index side, the query side goes to all of them."""
    if BITS % blocks or blocks % 2 or not 0 <= radius < blocks:
        raise ValueError("blocks must be even, divide the bits and be more than the radius")
    q = queries.select(F.col("f1").alias("q1"), F.col("f2").alias("q2")).distinct()
    x = index.groupBy(F.col("f1").alias("x1"), F.col("f2").alias("x2")).agg(F.count("*").alias("n"))
    q = q.select("q1", "q2", F.posexplode(block_keys(F.col("q1"), F.col("q2"), radius, blocks)).alias("k", "key")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    x = x.select("x1", "x2", "n", F.explode(block_keys(F.col("x1"), F.col("x2"), radius, blocks)).alias("key"), F.pmod(F.xxhash64("x1", "x2"), F.lit(SALTS)).cast("int").alias("salt"))
    met = q.join(x, ["key", "salt"]).withColumn("hamming", distance("q1", "q2", "x1", "x2")).where(F.col("hamming") <= radius)
    first = _first_table(F.col("k"), F.col("q1").bitwiseXOR(F.col("x1")), F.col("q2").bitwiseXOR(F.col("x2")), radius, blocks)
    return met.where(first).select("q1", "q2", "x1", "x2", "n", "hamming")


def search(queries: DataFrame, index: DataFrame, radius: int = RADIUS, blocks: int = BLOCKS, id_col: str = "doc_id") -> DataFrame:
    """(query_id, found_id, hamming) of every row of index within radius of a row of queries (both as from fingerprints), itself excluded by id.

    One row for each pair of ids: for counts and classes without them, see `within` and `neighbours`."""
    left = queries.select(F.col(id_col).alias("query_id"), F.col("f1").alias("q1"), F.col("f2").alias("q2"))
    right = index.select(F.col(id_col).alias("found_id"), F.col("f1").alias("x1"), F.col("f2").alias("x2"))
    return within(queries, index, radius, blocks).join(left, ["q1", "q2"]).join(right, ["x1", "x2"]).where("query_id <> found_id").select("query_id", "found_id", "hamming")


def neighbours(queries: DataFrame, index: DataFrame, radius: int = RADIUS, blocks: int = BLOCKS) -> DataFrame:
    """(f1, f2, n_within, n_classes) for each distinct fingerprint of queries: rows and distinct fingerprints of index within radius (its own among them)."""
    return within(queries, index, radius, blocks).groupBy(F.col("q1").alias("f1"), F.col("q2").alias("f2")).agg(F.sum("n").alias("n_within"), F.count("*").alias("n_classes"))


def _bucket(x: Column, bounds: list[int]) -> Column:
    """How many bounds are at most x, by bisection; 0 for null."""
    if not bounds:
        return F.lit(0)
    held = F.lit(np.array(bounds, dtype=np.int64))
    steps = F.lit(np.array([1 << i for i in reversed(range(len(bounds).bit_length()))], dtype=np.int32))
    return F.aggregate(steps, F.lit(0), lambda at, step: F.when(F.get(held, at + step - 1) <= x, at + step).otherwise(at))


def with_next(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(bucket, rn, ghost, id, text, next_text): rows in id order with the text of the row after (after the last: the first).

    Ids are cut at quantiles into range buckets; each bucket also gets the first row of the one after, as its ghost, so that one exchange of the texts is enough."""
    rows = docs.select(number(docs, id_col).alias("id"), F.coalesce(text_col, F.lit("")).alias("text"))
    n = min(MOST_BUCKETS, max(1, rows.count() // BUCKET_ROWS))
    bounds = rows.agg(F.percentile_approx("id", [i / n for i in range(1, n)], max(10_000, 4 * n))).first()[0] if n > 1 else None
    rows = rows.withColumn("bucket", _bucket(F.col("id"), sorted(set(bounds or []))))
    firsts = rows.groupBy("bucket").agg(F.min(F.struct(F.col("id").isNotNull().alias("real"), "id")).alias("f"))
    ring = Window.orderBy("bucket")  # at most MOST_BUCKETS rows
    ends = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    heads = firsts.select(F.col("f.id").alias("head"), F.coalesce(F.lag("bucket").over(ring), F.last("bucket").over(ends)).alias("target"))
    ghosts = rows.join(F.broadcast(heads), F.col("id").eqNullSafe(F.col("head"))).groupBy("target").agg(F.min("text").alias("text"))
    both = rows.select("bucket", F.lit(False).alias("ghost"), "id", "text").unionByName(ghosts.select(F.col("target").alias("bucket"), F.lit(True).alias("ghost"), F.lit(None).cast("long").alias("id"), "text"))
    order = Window.partitionBy("bucket").orderBy("ghost", F.col("id").asc_nulls_first(), "text")
    return both.select("bucket", F.row_number().over(order).alias("rn"), "ghost", "id", "text", F.coalesce(F.lead("text").over(order), F.lit("")).alias("next_text"))


def edited_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", halves: bool = False) -> DataFrame:
    """Each text against its edited form (the last half of its code points replaced by the first as many of the next document) and against the next document; with halves, f1 and f2 too."""
    n = F.length("text")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), n - half), F.substring(F.col("next_text"), F.lit(1), half))
    keys = ["bucket", "rn", "ghost", "id", "n_chars", "edited_sha256"]
    rows = with_next(docs, id_col, text_col).withColumn("edited", edited).select(
        "bucket", "rn", "ghost", "id", n.cast("long").alias("n_chars"), F.sha2("edited", 256).alias("edited_sha256"),
        F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("text").alias("t")), F.struct(F.lit(1).alias("side"), F.col("edited").alias("t")))).alias("s"))
    got = votes(rows.where("NOT ghost OR s.side = 0").select(*keys, F.col("s.side").alias("side"), F.col("s.t").alias("t")), [*keys, "side"], "t")
    one = lambda f, side: F.max(F.when(F.col("side") == side, F.col(f)))
    pair = got.groupBy(*keys).agg(one("f1", 0).alias("f1"), one("f2", 0).alias("f2"), one("f1", 1).alias("e1"), one("f2", 1).alias("e2"))
    order = Window.partitionBy("bucket").orderBy("ghost", "rn")
    pair = pair.withColumn("n1", F.lead("f1").over(order)).withColumn("n2", F.lead("f2").over(order)).where("NOT ghost")
    return pair.select(
        F.col("id").alias(id_col), "n_chars", "edited_sha256", hexed(F.col("f1"), F.col("f2")).alias("fingerprint"), hexed(F.col("e1"), F.col("e2")).alias("edited_fingerprint"),
        (1 - distance("f1", "f2", "e1", "e2") / BITS).alias("near_edited"), (1 - distance("f1", "f2", "n1", "n2") / BITS).alias("near_next"), *(["f1", "f2"] if halves else []))


def digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", every: int = 100, radius: int = RADIUS, blocks: int = BLOCKS) -> DataFrame:
    """edited_fingerprints with n_near long: for rows whose id is divisible by `every` (the queries), how many other rows have a fingerprint within radius, null for the rest."""
    rows = cut(edited_fingerprints(docs, id_col, text_col, halves=True))
    asks = F.coalesce(F.col(id_col) % every == 0, F.lit(False))
    near = neighbours(rows.where(asks).select("f1", "f2"), rows.select("f1", "f2"), radius, blocks).select("f1", "f2", "n_within")
    found = rows.where(asks).join(near, ["f1", "f2"]).withColumn("n_near", F.col("n_within") - 1).drop("n_within", "f1", "f2")
    return rows.where(~asks).drop("f1", "f2").withColumn("n_near", F.lit(None).cast("long")).unionByName(found)
