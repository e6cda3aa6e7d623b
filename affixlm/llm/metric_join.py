"""Exact near-duplicates of embeddings: a metric range join on the unit sphere.

Cosine >= c is the Euclidean distance <= eps = sqrt(2 - 2c) between unit vectors. Within each label, pivots cut the vectors into cells (nearest
pivot). A vector y is sent to the cell of pivot p as an outer member if its distance to the bisector between p and its own pivot, (d(y,p)^2 - d(y,own)^2) /
(2 d(p,own)), is at most eps: by the triangle inequality no nearer vector can have a partner on the other side. So each cell alone knows all
partners of its inner members; cells join independently, in blocks of bounded size that are dealt over tasks, and each block returns
counts and a spanning forest of its links, never its pairs. Equal vectors of a label form a class and meet once.

Pivots are a bounded sample (MOST_PIVOTS per cell and round, by hash order); they only steer the dealing, the result is exact whatever they are. A cell that is still large
is dealt again by pivots of its own, so cells stay of one size while the table grows. Vectors of floats or doubles are taken as they are; cosines are in double precision.

Defined cases: null label, null, empty or zero vectors, and vectors that hold null or non-finite numbers link with nothing; so do vectors of
unequal length and rows without vec_id. Rows that repeat a vec_id count as vectors of their own. Extra columns are ignored."""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, number
from .graph import components

LEAST, CELL_ROWS, MOST_PIVOTS, BLOCK = 0.98, 4096, 64, 1024
#: A cell of more than SPLIT * CELL_ROWS members is dealt again, in at most LEVELS rounds (the result is the same however many).
SPLIT, LEVELS, SPREAD = 8, 4, 4
#: Room for rounding: partners are sought a little beyond eps; the cosine itself decides.
SLACK = 1e-7


def _matrix(column) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)


def _unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def deal(members: DataFrame, eps: float) -> DataFrame:
    """members: (label, cell, rep, n, vector, inner, pivots). One row for each part of its cell that a vector belongs to; the part is added to the cell's name.

    Partners of an inner member are all in its cell; the part of its nearest pivot has them all again, so parts can be dealt further in the same way."""
    kind = members.schema["vector"].dataType.elementType.simpleString()

    def run(batches):
        for batch in batches:
            rows, cells, inner, was = [], [], [], batch.column(5).to_numpy(zero_copy_only=False)
            for row in range(batch.num_rows):
                p = _unit(_matrix(batch.column(6)[row].values))
                x = _unit(_matrix(batch.column(4).slice(row, 1)))
                d = np.sqrt(np.maximum(((p - x) ** 2).sum(axis=1), 0))
                own = int(d.argmin())
                apart = np.sqrt(((p - p[own]) ** 2).sum(axis=1))
                near = np.flatnonzero((d * d - d[own] ** 2 <= 2 * apart * (eps + SLACK)) & (apart > 0))
                parts = [own, *(int(c) for c in near if c != own)]
                base = batch.column(1)[row].as_py()
                rows += [row] * len(parts)
                cells += [f"{base}.{c}" for c in parts]
                inner += [bool(was[row]), *[False] * (len(parts) - 1)]
            if rows:
                got = batch.take(pa.array(rows))
                yield pa.RecordBatch.from_arrays([got.column(0), pa.array(cells, pa.string()), *(got.column(i) for i in (2, 3, 4)), pa.array(inner)], ["label", "cell", "rep", "n", "vector", "inner"])

    return members.mapInArrow(run, f"label string, cell string, rep long, n long, vector array<{kind}>, inner boolean")


def cells(classes: DataFrame, eps: float) -> DataFrame:
    """(label, cell, rep, n, vector, inner): each label cut into cells of about CELL_ROWS members, in at most LEVELS rounds of at most MOST_PIVOTS parts a cell.

    A round deals only the cells that are still too large. A cell whose parts would hold more than SPREAD times its members (most are nearer than eps
    to each other, so pivots can't part them) stays whole; blocks take it from there."""
    done, todo = [], classes.withColumns({"cell": F.lit(""), "inner": F.lit(True)}).select("label", "cell", "rep", "n", "vector", "inner")
    for level in range(LEVELS):
        size = todo.groupBy("label", "cell").agg(F.count("*").alias("size"))
        drawn = todo.select("label", "cell", "vector", F.row_number().over(Window.partitionBy("label", "cell").orderBy(F.xxhash64("rep", F.lit(level)), "rep")).alias("k")).where(F.col("k") <= MOST_PIVOTS)
        pivots = drawn.join(size, ["label", "cell"]).where(F.col("k") <= F.ceil(F.col("size") / CELL_ROWS)).groupBy("label", "cell").agg(F.collect_list("vector").alias("pivots"))
        dealt = cut(deal(todo.join(pivots, ["label", "cell"]).select("label", "cell", "rep", "n", "vector", "inner", "pivots"), eps))
        whole = F.regexp_replace("cell", r"\.[0-9]+$", "")
        parts = cut(dealt.groupBy("label", "cell").agg(F.count("*").alias("members")))
        crowded = cut(parts.groupBy("label", whole.alias("cell")).agg(F.sum("members").alias("members")).join(size, ["label", "cell"]).where(F.col("members") > SPREAD * F.col("size")).select("label", "cell"))
        if crowded.take(1):
            done.append(todo.join(crowded, ["label", "cell"], "left_semi"))
            of = crowded.withColumnRenamed("cell", "whole")
            dealt = dealt.withColumn("whole", whole).join(of, ["label", "whole"], "left_anti").drop("whole")
            parts = parts.withColumn("whole", whole).join(of, ["label", "whole"], "left_anti").drop("whole")
        large = parts.where(F.col("members") > SPLIT * CELL_ROWS).select("label", "cell")
        if level == LEVELS - 1 or not large.take(1):
            done.append(dealt)
            break
        done.append(dealt.join(large, ["label", "cell"], "left_anti"))
        todo = cut(dealt.join(large, ["label", "cell"], "left_semi"))
    return reduce(DataFrame.unionByName, [d.select("label", "cell", "rep", "n", "vector", "inner") for d in done])


def _forest(x: np.ndarray, y: np.ndarray, size: int) -> np.ndarray:
    """Least connected node of each of size nodes under the links x-y."""
    low = np.arange(size)
    while True:
        was = low.copy()
        least = np.minimum(low[x], low[y])
        np.minimum.at(low, x, least)
        np.minimum.at(low, y, least)
        low = low[low]
        if (low == was).all():
            return low


def _block(least: float):
    def run(table: pa.Table) -> pa.Table:
        left = table.filter(table["role"].combine_chunks().cast(pa.bool_()))
        right = table.filter(pa.array(~table["role"].to_numpy().astype(bool)))
        a, b, w = left["rep"].to_numpy(), right["rep"].to_numpy(), right["n"].to_numpy()
        if not len(a) or not len(b):
            return pa.table({"rep": pa.array([], pa.int64()), "links": pa.array([], pa.int64()), "root": pa.array([], pa.int64())})
        near = (_unit(_matrix(left["vector"])) @ _unit(_matrix(right["vector"])).T >= least) & (a[:, None] != b[None, :])
        i, j = np.nonzero(near)
        nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
        root = nodes[_forest(at[: len(a)][i], at[len(a) :][j], len(nodes))]
        links = np.zeros(len(nodes), np.int64)
        np.add.at(links, at[: len(a)], (near * w[None, :]).sum(axis=1))
        told = (links > 0) | (root != nodes)
        return pa.table({"rep": nodes[told], "links": links[told], "root": root[told]})

    return run


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", least: float = LEAST) -> DataFrame:
    """(id_col, n_links, component_id, kept), one row for each row; links between vectors of one label at cosine >= least."""
    eps = math.sqrt(2 - 2 * least)
    held = vectors.schema[vector_col].dataType
    v = F.col(vector_col) if isinstance(held, T.ArrayType) and isinstance(held.elementType, (T.FloatType, T.DoubleType)) else F.col(vector_col).cast("array<double>")
    sound = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    usable = F.col(id_col).isNotNull() & F.col(label_col).isNotNull() & F.col(vector_col).isNotNull() & F.coalesce(sound, F.lit(False))
    rows = cut(vectors.select(number(vectors, id_col).alias("id"), F.when(usable, F.concat_ws("/", F.col(label_col).cast("string"), F.size(v).cast("string"))).alias("label"), F.when(usable, v).alias("vector")))
    classes = cut(rows.where("label IS NOT NULL").groupBy("label", "vector").agg(F.min("id").alias("rep"), F.count("*").alias("n")))
    dealt = cells(classes, eps)
    blocks = dealt.groupBy("label", "cell").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    block = F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int")
    every = F.sequence(F.lit(0), F.col("blocks") - 1)
    placed = dealt.join(blocks, ["label", "cell"]).withColumn("b", block)
    roles = F.concat(F.transform(every, lambda k: F.struct(F.lit(0).alias("role"), k.alias("i"), F.col("b").alias("j"))), F.when(F.col("inner"), F.transform(every, lambda k: F.struct(F.lit(1).alias("role"), F.col("b").alias("i"), k.alias("j")))).otherwise(F.array().cast("array<struct<role:int,i:int,j:int>>")))
    tasks = placed.select("label", "cell", "rep", "n", "vector", F.inline(roles))
    met = cut(tasks.groupBy("label", "cell", "i", "j").applyInArrow(_block(least), "rep long, links long, root long"))
    links = met.groupBy("rep").agg(F.sum("links").alias("links"))
    comps = components(met, "rep", "root")
    known = classes.join(links, "rep", "left").join(comps.withColumnRenamed("node", "rep"), "rep", "left").select("label", "vector", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    out = rows.join(known, ["label", "vector"], "left")
    component = F.coalesce("component_id", "id")
    return out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.col("id").eqNullSafe(component).alias("kept"))
