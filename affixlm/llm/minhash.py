"""Near-duplicates of documents: circulant MinHash, banding, confirmation on the full shingle sets.

* Set of a document: hashes (64 bits) of its distinct runs of five words, A-Z lowered; with fewer words the whole
  sequence; without words or with null text, empty, and linked with nothing.
* One permutation scatters a shingle over a ring of 2^20 places, the second ranks the places; coordinate k of the
  signature is the least rank among the set's places after a turn by k. So all coordinates come from two permutations, and the
  ranks that a shingle meets are neighbours in memory.
* Documents with equal sets (128-bit digest) form a class, a node of the graph; its least doc_id stands for it. Only classes are banded.
* `connect` finds the components of a group's links without ever holding all its pairs. Members are dealt once into blocks of bounded size, a few pivots into all of them, and each block
  returns a spanning forest; near copies meet in the pivots, so a group of them is one component after one pass, however large. Only members that are still in different components
  are dealt out once more, so that each two of them meet: the greatest component's members stay in their own blocks, and the others come to them.
* Buckets are connected by sketches alone, which gives clusters of likely copies; clusters are connected by the full shingle sets, where each link is confirmed or refused.
* Bands, rows and the sketch bound follow from the similarity asked for, so that a pair just at it is missed by the bands with probability MISS_BANDS at most, and by the
  sketch with MISS_SKETCH at most. At 0.85 these are 48 bands of 8, at 0.8 51 of 6, at 0.6 61 of 3. A similarity too low for WIDTH coordinates, and bands that miss more, are errors.

Defined cases: null doc_id - never linked, component null, kept; rows that repeat an id - each row is judged by its own text, so rows of one id and different texts may lie in different components;
equal rows get equal results. Ids are whole numbers, others are an error. Extra columns are ignored by `near_duplicates` and kept by `keep_one`."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import words as W
from .common import cut, number, small
from .graph import components

RING, SEED = 20, 11
#: Coordinates of a signature. A sketch keeps two bits of each, 32 coordinates in a long; the bands take the first bands * rows of them.
WIDTH = 384
MISS_BANDS, MISS_SKETCH = 2.5e-7, 3e-7
#: Rows of a block of sketches, bytes of a block of sets, and members of a group that meet all others.
BLOCK_ROWS, BLOCK_BYTES, PIVOTS = 2048, 16 << 20, 4


def banding(over: int, under: int) -> tuple[int, int]:
    """(bands, rows) for pairs at under / over: the most rows whose bands fit in WIDTH coordinates, and as many bands as MISS_BANDS asks for."""
    for rows in range(8, 0, -1):
        hit = (under / over) ** rows
        bands = math.ceil(math.log(MISS_BANDS) / math.log1p(-hit)) if hit < 1 else 1
        if bands * rows <= WIDTH:
            return bands, rows
    raise ValueError(f"similarity {under}/{over} is too low for {WIDTH} coordinates")


def sketch_least(over: int, under: int) -> int:
    """The most agreeing coordinates of a sketch that may be asked for: fewer occur with probability MISS_SKETCH at most in a pair at under / over. Coordinates that differ agree in two bits by chance in a quarter of cases."""
    p, below = (1 + 3 * under / over) / 4, 0.0
    for k in range(WIDTH):
        below += math.comb(WIDTH, k) * p**k * (1 - p) ** (WIDTH - k)
        if below > MISS_SKETCH:
            return k
    return WIDTH


def text_hash(text_col: str) -> Column:
    return F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))


def shingle_sets(column: pa.Array, size: int):
    """Sorted distinct shingle hashes of each text, in row order."""
    for _, buf, offs in W.slices(column):
        _, _, h, at = W.word_table(buf, offs, lower=True)
        g = W.grams(h, size)
        for a, b in zip(at[:-1], at[1:], strict=True):
            if b - a >= size:
                yield np.unique(g[a : b - size + 1])
            elif b > a:
                yield W.mix(W.grams(h[a:b], int(b - a)) + np.uint64(b - a))
            else:
                yield g[:0]


class Circulant:
    """Signatures from two permutations, the second one turned."""

    def __init__(self, bands: int, rows: int, seed: int):
        rank = np.random.Generator(np.random.PCG64(seed)).permutation(1 << RING).astype(np.int32)
        self.bands, self.rows, self.n = bands, rows, max(WIDTH, bands * rows)
        self.turns = np.lib.stride_tricks.sliding_window_view(np.concatenate([rank, rank[: self.n]]), self.n)
        self.factors = W.powers(rows + 1, np.uint64(0x2545F4914F6CDD1D))[1:]

    def signature(self, shingles: np.ndarray) -> np.ndarray:
        place = (W.mix(shingles ^ np.uint64(0x5851F42D4C957F2D)) >> np.uint64(64 - RING)).astype(np.int64)
        return np.min([self.turns[place[i : i + 1024]].min(axis=0) for i in range(0, len(place), 1024)], axis=0)

    def sketch(self, signature: np.ndarray) -> np.ndarray:
        two = (signature[:WIDTH].astype(np.uint64) & np.uint64(3)).reshape(-1, 32)
        return (two << np.arange(0, 64, 2, dtype=np.uint64)).sum(axis=1, dtype=np.uint64)

    def keys(self, signature: np.ndarray) -> np.ndarray:
        sums = (signature[: self.bands * self.rows].astype(np.uint64).reshape(self.bands, self.rows) * self.factors).sum(axis=1)
        return W.mix(sums + np.arange(1, self.bands + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def sketches(docs: DataFrame, id_col: str, text_col: str, size: int, bands: int, rows: int, seed: int) -> DataFrame:
    """(id, h, n_shingles, d1, d2, keys, sketch); h is a hash of the text, d1 and d2 digest the set, keys has one bucket for each band."""

    def run(batches):
        ring = Circulant(bands, rows, seed)
        for batch in batches:
            n, d1, d2, keys, sketch = [], [], [], [], []
            for s in shingle_sets(batch.column(2), size):
                n.append(len(s))
                d1.append(W.mix(s).sum(dtype=np.uint64))
                d2.append(W.mix(s + np.uint64(0x632BE59BD9B4E019)).sum(dtype=np.uint64))
                signature = ring.signature(s) if len(s) else None
                keys.append(W.signed(ring.keys(signature)) if len(s) else np.zeros(0, np.int64))
                sketch.append(W.signed(ring.sketch(signature)) if len(s) else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(W.signed(np.array(d1, np.uint64))), pa.array(W.signed(np.array(d2, np.uint64))), W.lists(keys, pa.int64()), W.lists(sketch, pa.int64())], ["id", "h", "n_shingles", "d1", "d2", "keys", "sketch"])

    narrow = docs.select(number(docs, id_col).alias("id"), text_hash(text_col).alias("h"), F.col(text_col).alias("text"))
    return narrow.mapInArrow(run, "id long, h long, n_shingles long, d1 long, d2 long, keys array<long>, sketch array<long>")


def _groups(batches, size: int):
    """Runs of rows with equal (g, i, j) of sorted batches: (rep, root, light, sketches, sets or None). What is held of a batch is copied, so that a group doesn't keep whole batches."""
    held: list[tuple] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = np.stack([batch.column(k).to_numpy() for k in range(3)], axis=1)
        cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1), batch.num_rows]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            key = tuple(keys[a])
            if key != last and held:
                yield _joined(held)
                held = []
            part = batch.slice(a, b - a)
            sets = [np.array(x) for x in shingle_sets(part.column(7), size)] if part.num_columns > 7 else None
            held.append((*(part.column(k).to_numpy(zero_copy_only=False).copy() for k in (3, 4, 5)), _flat(part.column(6))[1].copy(), sets))
            last = key
    if held:
        yield _joined(held)


def _joined(held: list[tuple]) -> tuple:
    rep = np.concatenate([h[0] for h in held])
    return rep, np.concatenate([h[1] for h in held]), np.concatenate([h[2] for h in held]), np.concatenate([h[3] for h in held]).reshape(len(rep), -1), [s for h in held for s in h[4]] if held[0][4] is not None else None


def _flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    offs = column.offsets.to_numpy()
    return offs - offs[0], column.values.to_numpy(zero_copy_only=False)[offs[0] : offs[-1]].view(np.uint64)


def forest(rows: DataFrame, over: int, under: int, least: int, size: int) -> DataFrame:
    """rows: (g, i, j, rep, root, light, sketch, [text]), sorted by the first three. (a, b): links that join members of a group with different roots, at most one less than members;
    pairs never leave, and pairs that are already connected or both not light are not looked at. With texts, links are decided on the full sets; else by the sketches alone."""

    def run(batches):
        for rep, known, light, sketch, sets in _groups(batches, size):
            if len(rep) < 2:
                continue
            root, out = np.unique(known, return_inverse=True)[1], []
            for k in range(len(rep) - 1):
                rest = np.flatnonzero((root[k + 1 :] != root[k]) & (light[k + 1 :] | light[k])) + k + 1
                if not len(rest):
                    continue
                odd = sketch[k] ^ sketch[rest]
                differ = np.bitwise_count((odd | odd >> np.uint64(1)) & np.uint64(0x5555555555555555)).sum(axis=1)
                for m in rest[differ <= 32 * sketch.shape[1] - least]:
                    if root[m] == root[k]:
                        continue
                    if sets is not None:
                        x, y = sets[k], sets[m]
                        if over * min(len(x), len(y)) < under * max(len(x), len(y)):
                            continue
                        both = len(np.intersect1d(x, y, assume_unique=True))
                        if over * both < under * (len(x) + len(y) - both):
                            continue
                    out.append((rep[k], rep[m]))
                    root[root == root[m]] = root[k]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([o[0] for o in out], pa.int64()), pa.array([o[1] for o in out], pa.int64())], ["a", "b"])

    return rows.mapInArrow(run, "a long, b long")


def connect(members: DataFrame, most: int, judge) -> DataFrame:
    """(node, component) by the links within groups. members: (g, rep, w), written; w is a member's weight, of which a block holds `most`; judge: the links that rows (g, i, j, rep, root, light) show."""
    blocks = lambda total: F.ceil(total / most).cast("int")
    pick = F.pmod(F.xxhash64("rep", F.lit(7)), F.lit(PIVOTS))
    groups = cut(members.groupBy("g").agg(F.sum("w").alias("w"), F.count("*").alias("n"), *[F.min(F.when(pick == k, F.col("rep"))).alias(f"p{k}") for k in range(PIVOTS)]).where("n > 1")
                 .select("g", blocks(F.col("w")).alias("b"), F.array(*[f"p{k}" for k in range(PIVOTS)]).alias("pivots")))
    own = F.pmod(F.xxhash64("rep"), F.col("b")).cast("int")
    spots = F.when((F.col("b") > 1) & F.array_contains(F.col("pivots"), F.col("rep")), F.sequence(F.lit(0), F.col("b") - 1)).otherwise(F.array(own))
    first = members.join(small(groups, 48), "g").select("g", F.explode(spots).alias("i"), F.lit(0).alias("j"), "rep", F.col("rep").alias("root"), F.lit(True).alias("light"))
    links = cut(judge(first))
    known = components(links, "a", "b")
    wide = groups.where("b > 1").select("g")
    if not wide.limit(1).count():
        return known
    #: Groups of several blocks that hold more than one component: all pairs between components, the greatest one's members in their own blocks.
    known = cut(known)
    placed = cut(members.join(small(wide, 8), "g").join(small(known.withColumnRenamed("node", "rep"), 16), "rep", "left").select("g", "rep", F.coalesce("component", "rep").alias("root"), "w"))
    parts = cut(placed.groupBy("g", "root").agg(F.sum("w").alias("w"), F.count("*").alias("n")))
    greatest = cut(parts.groupBy("g").agg(F.max_by("root", F.struct("n", "root")).alias("main"), F.count("*").alias("c"), F.sum("w").alias("all"), F.max_by("w", F.struct("n", "root")).alias("heavy")).where("c > 1")
                   .select("g", "main", blocks(F.col("heavy")).alias("hb"), blocks(F.col("all") - F.col("heavy")).alias("lb")))
    if not greatest.limit(1).count():
        return known
    light = F.col("root") != F.col("main")
    to = lambda n, f: F.transform(F.sequence(F.lit(0), n - 1), f)
    cell = lambda i, j: F.struct(i.cast("int").alias("i"), j.cast("int").alias("j"))
    at_h, at_l = F.pmod(F.xxhash64("rep"), F.col("hb")), F.pmod(F.xxhash64("rep"), F.col("lb"))
    #: Cells (heavy block, light block), and (-1 - light block, light block) for pairs of light members.
    of_light = F.concat(to(F.col("hb"), lambda i: cell(i, at_l)), to(F.col("lb"), lambda k: cell(-1 - F.least(k, at_l), F.greatest(k, at_l))))
    spots = F.when(light, of_light).otherwise(to(F.col("lb"), lambda j: cell(at_h, j)))
    again = placed.join(small(greatest, 32), "g").withColumn("light", light).select("g", F.inline(spots), "rep", "root", "light")
    more = cut(judge(again))
    return components(known.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more), "a", "b")


def decide(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, over: int = 100, under: int = 85,
           bands: int | None = None, rows: int | None = None, seed: int = SEED) -> DataFrame:
    """(id, h, n_shingles, d1, d2, component_id, kept), one row for each row of docs; links at over * |x & y| >= under * |x | y|."""
    if not 0 < under <= over:
        raise ValueError(f"under must be above 0 and at most over, not {under} of {over}")
    if bands is None and rows is None:
        bands, rows = banding(over, under)
    elif bands is None or rows is None or (1 - (under / over) ** rows) ** bands > MISS_BANDS:
        raise ValueError(f"{bands} bands of {rows} miss too many pairs at {under}/{over}; {banding(over, under)} would do")
    least = sketch_least(over, under)
    rowset = cut(sketches(docs, id_col, text_col, size, bands, rows, seed))
    real = rowset.where("n_shingles > 0 AND id IS NOT NULL")
    low = F.min(F.struct("id", "h"))
    classes = real.groupBy("n_shingles", "d1", "d2").agg(low.alias("low"), F.min_by(F.struct("keys", "sketch"), "id").alias("s"), F.count("*").alias("copies"))
    classes = cut(classes.select("n_shingles", "d1", "d2", F.col("low.id").alias("low"), F.col("low.h").alias("h"), "s.keys", "s.sketch", "copies", F.monotonically_increasing_id().alias("rep")))
    dealt = classes.select(F.explode("keys").alias("g"), "rep")
    full = dealt.groupBy("g").agg(F.count("*").alias("n"), F.min("rep").alias("lo"), F.bit_xor(F.xxhash64("rep")).alias("x"), F.sum(F.xxhash64("rep", F.lit(1)).cast("decimal(20,0)")).alias("s")).where("n > 1")
    #: Buckets with the same members say the same; one of them is kept.
    buckets = cut(full.groupBy("n", "lo", "x", "s").agg(F.min("g").alias("g")).select("g"))
    members = cut(dealt.join(small(buckets, 8), "g"))
    met = cut(members.select("rep").distinct())
    sketch = cut(classes.join(small(met, 8), "rep", "left_semi").select("rep", "n_shingles", "sketch", "low", "h"))
    place, columns = ["g", "i", "j"], ["g", "i", "j", "rep", "root", "light", "sketch"]
    prints = small(sketch.select("rep", "sketch"), 120)

    def by_sketch(spots: DataFrame) -> DataFrame:
        return forest(spots.join(prints, "rep").select(*columns).repartition(*place).sortWithinPartitions(*place), over, under, least, size)

    likely = connect(members.withColumn("w", F.lit(1)), BLOCK_ROWS, by_sketch)
    clusters = cut(likely.join(sketch, F.col("node") == F.col("rep")).select("component", "rep", "n_shingles", "sketch", "low", "h"))
    repeats = real.groupBy("id", "h").agg(F.count("*").alias("c")).where("c > 1").limit(1).count() > 0
    texts = docs.select(number(docs, id_col).alias("low"), text_hash(text_col).alias("h"), F.col(text_col).alias("text"))

    def by_sets(spots: DataFrame) -> DataFrame:
        held = texts.join(small(cut(spots.join(clusters.select("rep", "sketch", "low", "h"), "rep")), 170), ["low", "h"]).select(*columns, "text")
        held = held.dropDuplicates([*place, "rep"]) if repeats else held
        return forest(held.repartition(*place).sortWithinPartitions(*place), over, under, least, size)

    labels = cut(connect(clusters.select(F.col("component").alias("g"), "rep", (F.col("n_shingles") * 8).alias("w")), BLOCK_BYTES, by_sets))

    named = labels.join(classes.select("rep", "low"), F.col("node") == F.col("rep")).select("rep", "low", "component")
    least_id = cut(named.groupBy("component").agg(F.min("low").alias("component_id")))
    linked = cut(named.join(small(least_id, 16), "component").select("rep", "component_id"))
    told = classes.join(small(linked, 16), "rep", "left").select("n_shingles", "d1", "d2", F.coalesce("component_id", "low").alias("component_id"))
    out = rowset.select("id", "h", "n_shingles", "d1", "d2").join(told, ["n_shingles", "d1", "d2"], "left")
    component = F.when(F.col("id").isNotNull(), F.coalesce("component_id", "id"))
    return out.select("id", "h", "n_shingles", "d1", "d2", component.alias("component_id"), F.col("id").eqNullSafe(component).alias("kept"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """(id_col, n_shingles, component_id, kept), one row for each row of docs; links at over * |x & y| >= under * |x | y|."""
    return decide(docs, id_col, text_col, **options).select(F.col("id").alias(id_col), "n_shingles", "component_id", "kept")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """docs with one row of each component: the one of its least id, and of rows that repeat this id one. Rows without words or id all stay."""
    told = cut(decide(docs, id_col, text_col, **options))
    same = told.where("kept AND id IS NOT NULL AND n_shingles > 0").groupBy("id", "n_shingles", "d1", "d2").agg(F.min("h").alias("first"), F.max("h").alias("last"), F.count("*").alias("c")).where("c > 1")
    same = cut(same)
    gone = told.where("NOT kept").select("id", "h").unionByName(told.join(small(same, 48), ["id", "n_shingles", "d1", "d2"]).where("h <> first").select("id", "h"))
    gone = cut(gone.distinct().select(F.col("id").alias("__id"), F.col("h").alias("__h")))
    at = (number(docs, id_col) == F.col("__id")) & (text_hash(text_col) == F.col("__h"))
    left = docs.join(small(gone, 16), at, "left_anti")
    if not same.limit(1).count():
        return left
    again = small(same.select(F.col("id").alias("__id"), F.col("first").alias("__h")), 16)
    return left.join(again, at, "left_anti").unionByName(left.join(again, at, "left_semi").dropDuplicates([id_col, text_col]))
