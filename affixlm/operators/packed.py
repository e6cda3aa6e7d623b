"""Trigram counts as packed arrays: tasks hand on keys with the morphemes that they name, which are read under a vocabulary and summed in parts of the middle morphemes. No trigram needs a row, and a part has all that the smoothing votes of its trigrams need."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from affixlm.sources.io import stored

from .kernel import PAD, UNKNOWN

#: A key has the numbers of a, b and m, of so many bits each.
BITS = 21
IDS, PAIR = (1 << BITS) - 1, (1 << 2 * BITS) - 1
#: Keys of a row, of a part, and those that a task holds before it hands them on.
ROW_KEYS, PART_KEYS, MOST_KEYS = 500_000, 500_000, 3_000_000
ROWS, PARTS = "lang string, n long, names array<string>, keys binary, counts binary", "lang string, part int, n long, keys binary, counts binary"
NONE = [PAD, UNKNOWN]


def summed(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted keys, equal ones added up."""
    if not len(keys):
        return keys, counts
    order = np.argsort(keys)
    keys, counts = keys[order], counts[order]
    new = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    return keys[new], np.add.reduceat(counts, new)


def pack(lang: str | None, names: pa.Array, keys: np.ndarray, counts: np.ndarray) -> Iterator[tuple]:
    """Rows of ROWS; each names only what its keys need."""
    for i in range(0, len(keys), ROW_KEYS):
        k = keys[i : i + ROW_KEYS]
        used, each = np.unique(np.concatenate([k >> 2 * BITS, k >> BITS & IDS, k & IDS]), return_inverse=True)
        a, b, m = np.split(each.astype(np.int64), 3)
        yield lang, len(k), names.take(pa.array(used)).to_pylist(), (a << 2 * BITS | b << BITS | m).tobytes(), counts[i : i + ROW_KEYS].astype(np.int64).tobytes()




def _rows(batch: pa.RecordBatch) -> Iterator[tuple]:
    for i, lang in enumerate(batch["lang"].to_pylist()):
        yield i, lang, *(np.frombuffer(batch[c][i].as_buffer(), np.int64) for c in ("keys", "counts"))


def _texts(lang: str | None, names: pa.Array, keys: np.ndarray, counts: np.ndarray) -> Iterator[pa.RecordBatch]:
    for i in range(0, len(keys), 100_000):
        k = keys[i : i + 100_000]
        yield pa.RecordBatch.from_arrays([pa.array([lang] * len(k), pa.string()), *(names.take(pa.array(x)) for x in (k >> 2 * BITS, k >> BITS & IDS, k & IDS)), pa.array(counts[i : i + 100_000])], ["lang", "a", "b", "m", "n"])


TEXTS = "lang string, a string, b string, m string, n long"


def texts(rows: DataFrame) -> DataFrame:
    """(lang, a, b, m, n) of ROWS; trigrams of several rows are not added up."""

    def run(batches):
        for batch in batches:
            for i, lang, keys, counts in _rows(batch):
                yield from _texts(lang, batch["names"][i].values, keys, counts)

    return rows.select("lang", "names", "keys", "counts").mapInArrow(run, TEXTS)


def of_arrays(spark, found: dict[str, tuple], weight: int = 1) -> DataFrame:
    """ROWS of `lm.arrays`."""
    out = []
    for lang, (names, a, b, m, n) in found.items():
        a, b, m = (x.astype(np.int64) for x in (a, b, m))
        out += pack(lang, pa.array(names, pa.string()), a << 2 * BITS | b << BITS | m, n * weight)
    return spark.createDataFrame(out, ROWS)


@dataclass
class Coded:
    """Counts under a vocabulary: names of each language, and parts of sorted keys, stored."""

    names: dict[str | None, pa.Array]
    table: DataFrame
    size: int
    parts: int
    _single: dict[str | None, tuple] = field(default_factory=dict)

    def texts(self) -> DataFrame:
        """(lang, a, b, m, n)."""
        shared = self.table.sparkSession.sparkContext.broadcast(self.names)

        def run(batches):
            for batch in batches:
                for _, lang, keys, counts in _rows(batch):
                    yield from _texts(lang, shared.value.get(lang, pa.array(NONE)), keys, counts)

        return self.table.select("lang", "keys", "counts").mapInArrow(run, TEXTS)

    def collected(self) -> dict[str | None, tuple]:
        """(names, sorted keys, counts) of each language, for one process."""
        found, held = self.table.select("lang", "keys", "counts").toArrow(), {}
        for batch in found.to_batches():
            for _, lang, keys, counts in _rows(batch):
                held.setdefault(lang, []).append((keys, counts.astype(np.int32) if counts.max(initial=0) < 1 << 31 else counts))
        out = {}
        for lang in list(held):
            keys, counts = (np.concatenate(x) for x in zip(*held.pop(lang), strict=True))
            order = np.argsort(keys)
            out[lang] = self.names.get(lang, pa.array(NONE)).to_pylist(), keys[order], counts[order]
        return out

    def single(self) -> dict[str | None, tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Of each morpheme of a language: its trigrams as the last one, as the middle one, and as the last one without the unknown class in them."""
        if self._single:
            return self._single
        unknown = self._unknown()

        def counts(batches):
            held = {}
            for batch in batches:
                for _, lang, keys, n in _rows(batch):
                    held.setdefault(lang, []).append((keys, n, _seen(keys, unknown.get(lang, 1))))
            for lang, found in held.items():
                each = [(keys & IDS, n) for keys, n, _ in found], [(keys >> BITS & IDS, n) for keys, n, _ in found], [((keys & IDS)[own], n[own]) for keys, n, own in found]
                for k, some in enumerate(each):
                    m, n = summed(*(np.concatenate(x) for x in zip(*some, strict=True)))
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(m), pa.string()), pa.array([k] * len(m), pa.int32()), pa.array(m), pa.array(n)], ["lang", "k", "m", "n"])

        found = self.table.select("lang", "keys", "counts").mapInArrow(counts, "lang string, k int, m long, n long").groupBy("lang", "k", "m").agg(F.sum("n").alias("n")).toArrow()
        kind, m, n = (found[c].to_numpy() for c in ("k", "m", "n"))
        langs = np.array(found["lang"].to_pylist(), object)
        for g in set(langs.tolist()):
            own = [np.flatnonzero((langs == g) & (kind == k)) for k in range(3)]
            self._single[g] = tuple(np.bincount(m[x], n[x], len(self.names.get(g, NONE))) for x in own)
        return self._single

    def _unknown(self) -> dict[str | None, int]:
        return {g: x.index(UNKNOWN).as_py() for g, x in self.names.items()}

    def weights(self) -> dict[str | None, tuple[float, float, float]]:
        """`lm.leave_one_out` of the trigrams without the unknown class. A part has all pairs that its trigrams begin and end with; counts of single morphemes are sent to all."""
        spark, unknown = self.table.sparkSession, self._unknown()
        parts, single = self.table.select("lang", "keys", "counts"), {g: x[2] for g, x in self.single().items()}
        shared = spark.sparkContext.broadcast(single)

        def votes(batches):
            for lang, keys, n in ((lang, keys[own], n[own]) for batch in batches for _, lang, keys, n in _rows(batch) for own in [_seen(keys, unknown.get(lang, 1))]):
                if not len(keys):
                    continue
                c1, b = shared.value[lang], keys >> BITS & IDS
                total = float(c1.sum())
                r3, r2, r1 = _ratio(n, _over(keys >> BITS, n)), _ratio(_over(keys & PAIR, n), _over(b, n)), _ratio(c1[keys & IDS], total)
                order = np.where((r3 >= r2) & (r3 >= r1), 3, np.where(r2 >= r1, 2, 1))
                yield pa.RecordBatch.from_arrays([pa.array([lang], pa.string()), *(pa.array([int(n[order == k].sum())], pa.int64()) for k in (1, 2, 3))], ["lang", "o1", "o2", "o3"])

        out = parts.mapInArrow(votes, "lang string, o1 long, o2 long, o3 long").groupBy("lang").agg(*(F.sum(f"o{k}").alias(f"o{k}") for k in (1, 2, 3))).collect()
        shared.unpersist()
        return {r["lang"]: tuple(r[f"o{k}"] / (r["o1"] + r["o2"] + r["o3"]) for k in (1, 2, 3)) for r in out}


def _seen(keys: np.ndarray, unknown: int) -> np.ndarray:
    return (keys >> 2 * BITS != unknown) & (keys >> BITS & IDS != unknown) & (keys & IDS != unknown)


def part_of(b: np.ndarray, parts: int) -> np.ndarray:
    """The part of trigrams with these morphemes in the middle."""
    return ((b.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)) % np.uint64(parts)).astype(np.int64)


def dealt(part: np.ndarray, *columns: np.ndarray) -> Iterator[tuple]:
    """(part, its items of each column)."""
    order = np.argsort(part, kind="stable")
    part, columns, start = part[order], [x[order] for x in columns], 0
    for end in (np.flatnonzero(part[1:] != part[:-1]) + 1).tolist() + [len(part)] if len(part) else ():
        yield int(part[start]), *(x[start:end] for x in columns)
        start = end


def _over(key: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The sum of n over each key, for each of its rows."""
    order = np.argsort(key)
    own = key[order]
    new = np.append(True, own[1:] != own[:-1])
    out = np.empty(len(key))
    out[order] = np.add.reduceat(n[order], np.flatnonzero(new))[np.cumsum(new) - 1]
    return out


def _ratio(count: np.ndarray, total: np.ndarray | float) -> np.ndarray:
    return np.where(np.asarray(total) > 1, (count - 1) / np.maximum(np.asarray(total) - 1, 1), 0.0)


def merged(rows: DataFrame, names: dict[str | None, list[str]]) -> Coded:
    """ROWS summed under the vocabulary of names: stems without a name are read as the unknown class."""
    arrays = {g: pa.array(x, pa.string()) for g, x in names.items()}
    shared = rows.sparkSession.sparkContext.broadcast(arrays)
    total = rows.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]
    parts = max(1, -(-total // PART_KEYS))

    def handed(lang, found):
        keys, counts = summed(*(np.concatenate(x) for x in zip(*found, strict=True)))
        for part, k, n in dealt(part_of(keys >> BITS & IDS, parts), keys, counts):
            yield pa.RecordBatch.from_arrays([pa.array([lang], pa.string()), pa.array([part], pa.int32()), pa.array([len(k)], pa.int64()), *(pa.array([x.tobytes()], pa.binary()) for x in (k, n))], ["lang", "part", "n", "keys", "counts"])

    def code(batches):
        number, held = {}, {}
        for batch in batches:
            for i, lang, keys, counts in _rows(batch):
                if lang not in number:
                    number[lang] = {x: k for k, x in enumerate(shared.value[lang].to_pylist() if lang in shared.value else NONE)}
                no = number[lang]
                unknown = no[UNKNOWN]
                to = np.array([no[x] if x[-1:] == "#" or x[:1] == "+" else no.get(x, unknown) for x in batch["names"][i].as_py()], np.int64)
                own = held.setdefault(lang, [])
                own.append((to[keys >> 2 * BITS] << 2 * BITS | to[keys >> BITS & IDS] << BITS | to[keys & IDS], counts))
                if sum(len(k) for k, _ in own) > MOST_KEYS:
                    yield from handed(lang, held.pop(lang))
        for lang, found in held.items():
            yield from handed(lang, found)

    def add(key, table):
        keys, counts = summed(*(np.concatenate([np.frombuffer(x.as_buffer(), np.int64) for x in table[c]]) for c in ("keys", "counts")))
        return pa.table([[key[0].as_py()], [key[1].as_py()], [len(keys)], [keys.tobytes()], [counts.tobytes()]], pa.schema([("lang", pa.string()), ("part", pa.int32()), ("n", pa.int64()), ("keys", pa.binary()), ("counts", pa.binary())]))

    table = stored(rows.select("lang", "names", "keys", "counts").mapInArrow(code, PARTS).groupBy("lang", "part").applyInArrow(add, PARTS))
    return Coded(arrays, table, table.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"], parts)


__all__ = ["Coded", "dealt", "merged", "of_arrays", "pack", "part_of", "summed", "texts"]
