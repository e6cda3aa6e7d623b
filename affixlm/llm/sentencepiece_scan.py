"""SentencePiece encoding and decoding by a max-plus parallel scan.

The vocabulary and its scores come from a public SentencePiece model file; the encoding is its unigram inference: the segmentation of the text into pieces with the greatest sum of scores
(a character without a piece is unknown: UNKNOWN below the least score, written as its byte pieces). Spaces become U+2581, with one in front.

* A text is cut into chunks. A boundary state says how many code points of the next chunk the piece across the boundary takes. A chunk's transfer matrix has, for each entry and
  exit state, the best score within the chunk; matrices multiply in the max-plus semiring, which is associative, so they are combined as a tree (FAN children a node), and the best score of each
  state at each chunk's start comes down that tree. Each chunk then tells from which entry state each exit state is reached, these small maps are joined from the right, and each
  chunk is backtraced on its own between its entry and exit state.
* No piece but a run of spaces holds a space after another character, and (where the vocabulary allows it, which is checked) none mixes letters with other characters, so a position between two
  such units has the state 0 only: the matrix of a chunk factors there. Units are solved once, all new ones of a batch at a time in arrays, and kept in a bounded table.
* Scores of the file are whole numbers, so sums are exact. Of segmentations with one score the one with the longest last piece is taken, then the longest before it, and so on. Each chunk sees
  the best scores that the whole text gives its states, so the result doesn't depend on where chunks end.

The public model file on hand is a merge-order (BPE) model. Merge order isn't a max-plus problem, so its own encoding is given by `method="merges"`, which calls the library on the stretches between such positions.

Defined cases: null counts as empty, which has no pieces; texts of any length are split, never cut short; repeated rows get equal results; an id may be null and of any type; extra columns are ignored."""

from __future__ import annotations

import hashlib
import re
from functools import lru_cache
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import words as W
from .common import cut

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
SPACE, UNKNOWN, CHUNK, FAN = "▁", 10, 1 << 16, 64
#: Units that a worker keeps, piece ids they may have together, the longest unit solved in arrays, and units solved at a time.
REMEMBERED, MOST_IDS, SHORT, TOGETHER = 1_000_000, 8_000_000, 40, 4096
_NEVER = -(1 << 60)
_STRETCH = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")


class Trie:
    """The vocabulary as arrays: transitions (node, character) -> node, and score and id of the piece that ends at a node."""

    def __init__(self, score: dict[str, float], ids: dict[str, int]):
        chars = sorted({c for p in score for c in p})
        self.code = np.zeros(0x110000, np.int64)
        self.code[[ord(c) for c in chars]] = np.arange(1, len(chars) + 1)
        self.width = len(chars) + 1
        step: dict[int, int] = {}
        ends: dict[int, str] = {}
        for p in score:
            node = 0
            for c in p:
                node = step.setdefault(node * self.width + int(self.code[ord(c)]), len(step) + 1)
            ends[node] = p
        self.keys = np.array(sorted(step), np.int64)
        self.to = np.array([step[k] for k in self.keys.tolist()], np.int64)
        self.worth, self.piece = np.full(len(step) + 1, float(_NEVER)), np.full(len(step) + 1, -1, np.int32)
        for node, p in ends.items():
            self.worth[node], self.piece[node] = score[p], ids[p]

    def follow(self, node: np.ndarray, code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Whether each transition is there, and where those lead that are."""
        key = node * self.width + code
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        there = self.keys[at] == key
        return there, self.to[at[there]]


def _points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le"), np.uint32)


class Pieces:
    """A model's vocabulary for unigram inference."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = m = sentencepiece.SentencePieceProcessor(model_file=path)
        usable = [i for i in range(m.get_piece_size()) if not (m.is_control(i) or m.is_unknown(i) or m.is_byte(i) or m.is_unused(i))]
        self.id = {m.id_to_piece(i): i for i in usable}
        self.score = {m.id_to_piece(i): m.get_score(i) for i in usable}
        self.score = {p: int(s) if float(s).is_integer() else s for p, s in self.score.items()}
        self.bytes = [m.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.longest = max(map(len, self.score))
        self.unknown = min(self.score.values()) - UNKNOWN
        self.trie = Trie(self.score, self.id)
        low = {i: bytes([b]) for b, i in enumerate(self.bytes)}
        self.raw = [low.get(i) or m.id_to_piece(i).replace(SPACE, " ").encode() for i in range(m.get_piece_size())]
        self.raw_array = pa.array(self.raw, pa.binary())
        self.kind = self._kinds()
        rnd = np.random.Generator(np.random.PCG64(77))
        self.value = rnd.integers(1, 2**64 - 1, 1 << 16, dtype=np.uint64) | np.uint64(1)
        self.forget()

    def _kinds(self) -> np.ndarray:
        """Kind of each code point: 0 space, 1 letter, 2 other, 3 a unit of its own. Whether two neighbours stand in one unit follows from their kinds alone; so it is enough that each
        piece is one unit, and characters of no piece may have any kind. Letters are others if a piece mixes them."""
        kind = np.full(0x110000, 2, np.uint8)
        kind[[ord(c) for p in self.score for c in p if c.isalpha()]] = 1
        kind[[ord(" "), ord(SPACE)]] = 0
        kind[[ord(c) for c in "\n\t\r" if not any(c in p and len(p) > 1 for p in self.score)]] = 3
        whole = "".join(self.score)
        sizes = np.array([len(p) for p in self.score])
        if self._starts(kind, _points(whole), np.cumsum(sizes) - sizes).sum() > len(sizes):
            kind[kind == 1] = 2
        return kind

    @staticmethod
    def _starts(kind: np.ndarray, points: np.ndarray, begins: np.ndarray) -> np.ndarray:
        """Whether a unit starts at each code point: a run of spaces with the run of letters or others after it."""
        k = kind[points]
        starts = np.ones(len(k), bool)
        before, now = k[:-1], k[1:]
        starts[1:] = (before == 3) | (now == 3) | ((before != now) & (before != 0))
        starts[begins] = True
        return starts

    def forget(self) -> None:
        self.hashes, self.slots = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.flat, self.at, self.sums, self.n = np.zeros(1 << 16, np.int32), np.zeros(1 << 12, np.int64), np.zeros(1 << 12), 0
        self.merged: dict[str, tuple[int, ...]] = {}

    def _keep(self, ids: list[np.ndarray], sums: np.ndarray) -> np.ndarray:
        """Slots of newly solved units."""
        k, sizes = self.n, np.array([len(i) for i in ids], np.int64)
        start, need = int(self.at[k]), k + len(ids) + 1
        if need > len(self.at):
            self.at, self.sums = np.resize(self.at, 2 * need), np.resize(self.sums, 2 * need)
        stop = start + int(sizes.sum())
        if stop > len(self.flat):
            self.flat = np.resize(self.flat, 2 * stop)
        self.at[k + 1 : need] = start + np.cumsum(sizes)
        self.sums[k : need - 1] = sums
        if stop > start:
            self.flat[start:stop] = np.concatenate(ids)
        self.n = need - 1
        return np.arange(k, self.n)

    def numbers(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Slots of all units of marked texts, and at which unit each text begins (one entry more)."""
        whole = "".join(texts)
        ends = np.cumsum([len(t) for t in texts])
        points = _points(whole)
        begins = (ends - [len(t) for t in texts])[[bool(t) for t in texts]]
        first = np.flatnonzero(self._starts(self.kind, points, begins)) if len(points) else np.zeros(0, np.int64)
        cuts = np.r_[0, np.searchsorted(first, ends)]
        if not len(first):
            return np.zeros(0, np.int64), cuts
        size = np.diff(np.r_[first, len(points)])
        place = np.arange(len(points)) - np.repeat(first, size)
        value = self.value[points & 0xFFFF] ^ (points >> 16).astype(np.uint64)
        h = W.mix(np.add.reduceat(value * W.powers(int(size.max()))[place], first) + size.astype(np.uint64))
        own, at, back = np.unique(h, return_index=True, return_inverse=True)
        if len(self.hashes) + len(own) > REMEMBERED or self.at[self.n] > MOST_IDS:
            self.forget()
        found = np.searchsorted(self.hashes, own)
        hit = np.zeros(len(own), bool)
        if len(self.hashes):
            hit = self.hashes[np.minimum(found, len(self.hashes) - 1)] == own
        slot = np.zeros(len(own), np.int64)
        slot[hit] = self.slots[found[hit]]
        new = np.flatnonzero(~hit)
        if len(new):
            new = new[np.argsort(size[at[new]], kind="stable")]
            units = [whole[a : a + n] for a, n in zip(first[at[new]].tolist(), size[at[new]].tolist(), strict=True)]
            few = int(np.searchsorted(size[at[new]], SHORT, side="right"))
            for a in range(0, few, TOGETHER):
                slot[new[a : min(a + TOGETHER, few)]] = self._keep(*self.solve_all(units[a : min(a + TOGETHER, few)]))
            for k in range(few, len(new)):
                best, tail = self.solve(units[k], 0, len(units[k]), len(units[k]))
                slot[new[k]] = self._keep([np.array(self.trace(units[k], 0, len(units[k]), tail), np.int32)], np.array([best[-1]], float))[0]
            added = np.sort(new)
            self.hashes, self.slots = np.insert(self.hashes, found[added], own[added]), np.insert(self.slots, found[added], slot[added])
        return slot[back], cuts

    def ids_of(self, slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Piece ids of all units, one after the other, and how many each has."""
        size = self.at[slots + 1] - self.at[slots]
        ends = np.cumsum(size)
        total = int(ends[-1]) if len(ends) else 0
        return self.flat[np.arange(total) + np.repeat(self.at[slots] - ends + size, size)], size

    def spelled(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes that the pieces spell, and where each begins (one entry more)."""
        decoded = self.raw_array.take(pa.array(ids, pa.int32()))
        data = np.frombuffer(decoded.buffers()[2], np.uint8) if len(ids) else np.zeros(0, np.uint8)
        return data, np.frombuffer(decoded.buffers()[1], np.int32)[: len(ids) + 1]

    def ids_of_texts(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Piece ids of marked texts, one after the other, and where those of each text begin (one entry more)."""
        slots, cuts = self.numbers(texts)
        ids, each = self.ids_of(slots)
        at = np.r_[0, np.cumsum(each)][cuts]
        want = "".join(texts).replace(SPACE, " ").encode()
        data, ends = self.spelled(ids)
        if data.tobytes() == want:
            return ids, at
        parts = []
        for k, t in enumerate(texts):
            own = ids[at[k] : at[k + 1]]
            if data[ends[at[k]] : ends[at[k + 1]]].tobytes() != t.replace(SPACE, " ").encode():
                _, back = self.solve(t, 0, len(t), len(t))
                own = np.array(self.trace(t, 0, len(t), back), np.int32)
            parts.append(own)
        return np.concatenate(parts), np.r_[0, np.cumsum([len(p) for p in parts])]

    def solve_all(self, units: list[str]) -> tuple[list[np.ndarray], np.ndarray]:
        """Piece ids and best score of each unit; units ascend by length. As `solve` and `trace`, for all at a time."""
        size = np.array([len(u) for u in units])
        n, most, t = len(units), int(size[-1]), self.trie
        code = np.zeros((n, most), np.int64)
        code[np.arange(most) < size[:, None]] = t.code[_points("".join(units))]
        best, back, piece = np.full((n, most + 1), float(_NEVER)), np.zeros((n, most + 1), np.int16), np.full((n, most + 1), -1, np.int32)
        best[:, 0] = 0
        for i in range(most):
            rows = np.arange(int(np.searchsorted(size, i, side="right")), n)
            node = np.zeros(len(rows), np.int64)
            alone = rows
            for end in range(i + 1, min(most, i + self.longest) + 1):
                there, node = t.follow(node, code[rows, end - 1])
                rows = rows[there]
                worth = t.worth[node]
                good = worth > _NEVER
                met, worth, own = rows[good], worth[good], t.piece[node[good]]
                if end == i + 1 and len(met) < len(alone):
                    none = np.setdiff1d(alone, met, assume_unique=True)
                    met, worth, own = np.r_[met, none], np.r_[worth, np.full(len(none), float(self.unknown))], np.r_[own, np.full(len(none), -1, np.int32)]
                reached = best[met, i] + worth
                more = reached > best[met, end]
                met = met[more]
                best[met, end], back[met, end], piece[met, end] = reached[more], i, own[more]
                if not len(rows):
                    break
        here, steps = size.copy(), []
        every = np.arange(n)
        while here.any():
            steps.append(np.where(here > 0, piece[every, here], -2))
            here = np.where(here > 0, back[every, here], 0)
        cuts = np.array(steps[::-1], np.int32).T
        ids = [row[row != -2] for row in cuts]
        for k in np.flatnonzero((cuts == -1).any(axis=1)):
            ids[k] = np.array(self.trace(units[k], 0, len(units[k]), back[k].tolist()), np.int32)
        return ids, best[every, size]

    def solve(self, text: str, begin: int, size: int, limit: int, start: list[float] | None = None) -> tuple[list, list[int]]:
        """Best score of reaching each position and the position before it (-1: none). Pieces start before size and end by limit. Paths start at begin, or at the positions that start gives scores."""
        best, back = [_NEVER] * (limit + 1), [-1] * (limit + 1)
        if start is None:
            best[begin] = 0
        else:
            for i, s in enumerate(start[: limit + 1]):
                best[i] = s
        get, longest = self.score.get, self.longest
        for i in range(begin, size):
            here = best[i]
            if here <= _NEVER // 2:
                continue
            for end in range(i + 1, min(limit, i + longest) + 1):
                s = get(text[i:end])
                if s is None:
                    if end > i + 1:
                        continue
                    s = self.unknown
                if here + s > best[end]:
                    best[end], back[end] = here + s, i
        return best, back

    def trace(self, text: str, begin: int, end: int, back: list[int]) -> list[int]:
        cuts = [end]
        while cuts[-1] > begin:
            cuts.append(back[cuts[-1]])
        ids: list[int] = []
        for a, b in pairwise(reversed(cuts)):
            i = self.id.get(text[a:b])
            ids.extend((i,) if i is not None else (self.bytes[c] for c in text[a:b].encode()))
        return ids

    def edges(self, chunk: str, more: str) -> tuple[int, int]:
        """Ends of the head and start of the tail of a chunk: between them its matrix factors. Equal to the chunk's length if it doesn't."""
        text = chunk + more
        at = [m.start() for m in re.finditer(f"(?<=[^{SPACE}]){SPACE}", text)]
        inner = [i for i in at if self.longest <= i <= len(chunk)]
        return (inner[0], inner[-1]) if inner else (len(chunk), len(chunk))

    def matrix(self, chunk: str, more: str) -> np.ndarray:
        """[entry state, exit state] -> best score; both count code points that the piece across the boundary takes."""
        text, n, width = chunk + more, len(chunk), self.longest
        out = np.full((width, width), float(_NEVER))
        head, tail = self.edges(chunk, more)
        if head == n and tail == n:
            for a in range(min(width, n + 1)):
                best, _ = self.solve(text, a, n, len(text))
                for b in range(min(width, len(text) - n + 1)):
                    out[a, b] = best[n + b]
            for a in range(n + 1, width):  # a piece that spans the whole chunk
                out[a, a - n] = 0
            return out
        left = np.array([self.solve(text[:head], a, head, head)[0][head] for a in range(min(width, head + 1))], float)
        middle = self.sums[self.numbers([text[head:tail]])[0]].sum()
        best, _ = self.solve(text[tail:], 0, n - tail, len(text) - tail)
        right = np.array([best[n - tail + b] for b in range(min(width, len(text) - n + 1))], float)
        out[: len(left), : len(right)] = left[:, None] + middle + right[None, :]
        return out

    def worth(self, text: str) -> float:
        best, _ = self.solve(text, 0, len(text), len(text))
        return best[len(text)]

    def sources(self, chunk: str, more: str, start: list[float]) -> list[int]:
        """Entry state from which each exit state is reached, given the best scores of the entry states."""
        text, n, width = chunk + more, len(chunk), self.longest
        head, _ = self.edges(chunk, more)
        if head < n:
            _, back = self.solve(text[:head], 0, head, head, start)
            return [self._first(head, back)] * width
        _, back = self.solve(text, 0, n, len(text), start)
        return [self._first(n + b, back) if n + b <= len(text) else 0 for b in range(width)]

    @staticmethod
    def _first(at: int, back: list[int]) -> int:
        while back[at] >= 0:
            at = back[at]
        return at

    def backtrace(self, chunk: str, more: str, start: list[float], entry: int, leave: int) -> list[int]:
        """Pieces that begin in the chunk, between its entry and exit state."""
        text, n = chunk + more, len(chunk)
        if entry >= n + leave:
            return []
        head, tail = self.edges(chunk, more)
        if head == n and tail == n:
            _, back = self.solve(text, 0, n, len(text), start)
            return self.trace(text, entry, n + leave, back)
        _, back = self.solve(text[:head], 0, head, head, start)
        ids = self.trace(text[:head], entry, head, back)
        ids += self.ids_of_texts([text[head:tail]])[0].tolist()
        _, back = self.solve(text[tail:], 0, n - tail, len(text) - tail)
        return ids + self.trace(text[tail:], 0, n - tail + leave, back)

    def merges(self, text: str) -> list[int]:
        """The library's own encoding of a whole marked text, stretch by stretch."""
        ids: list[int] = []
        for s in _STRETCH.findall(text):
            got = self.merged.get(s)
            if got is None:
                if s[0] != SPACE:
                    raise ValueError("a text is marked with a space in front")
                got = tuple(self.model.encode(s.replace(SPACE, " ")[1:]))
                if len(s) <= 32:
                    if len(self.merged) >= REMEMBERED:
                        self.merged.clear()
                    self.merged[s] = got
            ids.extend(got)
        return ids


@lru_cache(2)
def pieces(path: str) -> Pieces:
    return Pieces(path)


def marked(text: str) -> str:
    return SPACE + text.replace(" ", SPACE) if text else ""


def combine(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Max-plus product."""
    return np.maximum((a[:, :, None] + b[None, :, :]).max(axis=1), float(_NEVER))


def encoded(table: Pieces, column: pa.Array, method: str = "scan"):
    """(bytes, byte offsets, ids, id offsets) of runs of rows of a text column, each text as one chunk."""
    for _, buf, offs in W.slices(column):
        texts = [marked(buf[a:b].tobytes().decode()) for a, b in pairwise(offs)]
        if method == "merges":
            found = [table.merges(t) for t in texts]
            yield buf, offs, np.array([i for f in found for i in f], np.int32), np.r_[0, np.cumsum([len(f) for f in found])]
        else:
            yield buf, offs, *table.ids_of_texts(texts)


def _rows(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).alias("id"), F.coalesce(text_col, F.lit("")).alias("text"))


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str = MODEL, chunk: int = CHUNK, method: str = "scan") -> DataFrame:
    """(id_col, ids): piece ids of each row. Texts longer than chunk are dealt out as chunks, scanned, and backtraced chunk by chunk."""
    rows = _rows(docs, id_col, text_col)

    def run(batches):
        table = pieces(model)
        for batch in batches:
            ids = [found[a:b] for _, _, found, at in encoded(table, batch.column(1), method) for a, b in pairwise(at)]
            yield pa.RecordBatch.from_arrays([batch.column(0), W.lists(ids, pa.int32())], ["id", "ids"])

    kind = T.StructType([T.StructField("id", rows.schema["id"].dataType), T.StructField("ids", T.ArrayType(T.IntegerType()))])
    short = rows.where(F.length("text") <= chunk) if method == "scan" else rows
    out = short.mapInArrow(run, kind)
    if method == "scan":
        long = rows.where(F.length("text") > chunk).withColumn("key", F.sha2("text", 256))
        out = out.unionByName(long.select("id", "key").join(scan(long.select("key", "text"), model, chunk), "key").select("id", "ids"))
    return out.withColumnRenamed("id", id_col)


def _level(nodes: DataFrame) -> DataFrame:
    """Children (key, k, m, ...) gathered at their parents: (key, k, ms)."""
    return nodes.groupBy("key", F.floor(F.col("k") / FAN).cast("int").alias("k")).agg(F.array_sort(F.collect_list(F.struct("k", "m"))).alias("ms"))


def _square(flat) -> np.ndarray:
    m = np.asarray(flat)
    return m.reshape(int(len(m) ** 0.5), -1)


@F.arrow_udf(T.ArrayType(T.DoubleType()))
def _product(children: pa.Array) -> pa.Array:
    out = []
    for row in children:
        ms = [_square(x["m"].values) for x in row]
        while len(ms) > 1:
            ms = [combine(*ms[i : i + 2]) if i + 1 < len(ms) else ms[i] for i in range(0, len(ms), 2)]
        out.append(ms[0].reshape(-1))
    return pa.array(out, pa.list_(pa.float64()))


@F.arrow_udf(T.ArrayType(T.StructType([T.StructField("k", T.IntegerType()), T.StructField("v", T.ArrayType(T.DoubleType()))])))
def _descend(children: pa.Array, start: pa.Array) -> pa.Array:
    """Best scores of the entry states of each child, from those of the first; null: the start of the text."""
    out = []
    for row, v in zip(children, start, strict=True):
        now, got = None if not v.is_valid else np.asarray(v.values), []
        for x in row:
            m = _square(x["m"].values)
            if now is None:
                now = np.where(np.arange(len(m)) == 0, 0.0, float(_NEVER))
            got.append({"k": x["k"].as_py(), "v": now.tolist()})
            now = np.maximum((now[:, None] + m).max(axis=0), float(_NEVER))
        out.append(got)
    return pa.array(out, pa.list_(pa.struct([("k", pa.int32()), ("v", pa.list_(pa.float64()))])))


@F.arrow_udf(T.ArrayType(T.StructType([T.StructField("k", T.IntegerType()), T.StructField("entry", T.IntegerType()), T.StructField("leave", T.IntegerType())])))
def _states(maps: pa.Array) -> pa.Array:
    """Entry and exit state of each chunk of a text, from the right; a map has one small entry for each exit state."""
    out = []
    for row in maps.to_pylist():
        leave, got = 0, []
        for x in reversed(row):
            entry = x["source"][leave]
            got.append({"k": x["k"], "entry": entry, "leave": leave})
            leave = entry
        out.append(got)
    return pa.array(out, pa.list_(pa.struct([("k", pa.int32()), ("entry", pa.int32()), ("leave", pa.int32())])))


def scan(texts: DataFrame, model: str = MODEL, chunk: int = CHUNK) -> DataFrame:
    """texts: (key, text), equal keys for equal texts. (key, ids) of each distinct text; one that several rows share is encoded once."""

    def spread(batches):
        table = pieces(model)
        for batch in batches:
            for key, text in zip(*batch.columns, strict=True):
                t = marked(text.as_py())
                for k, a in enumerate(range(0, len(t), chunk)):
                    yield pa.RecordBatch.from_pydict({"key": [key.as_py()], "k": pa.array([k], pa.int32()), "part": [t[a : a + chunk]], "more": [t[a + chunk : a + chunk + table.longest - 1]]})

    @F.arrow_udf(T.ArrayType(T.DoubleType()))
    def matrix(part: pa.Array, more: pa.Array) -> pa.Array:
        table = pieces(model)
        return pa.array([table.matrix(p.as_py(), m.as_py()).reshape(-1) for p, m in zip(part, more, strict=True)], pa.list_(pa.float64()))

    @F.arrow_udf(T.ArrayType(T.IntegerType()))
    def source(part: pa.Array, more: pa.Array, start: pa.Array) -> pa.Array:
        table = pieces(model)
        return pa.array([table.sources(*(v.as_py() for v in x)) for x in zip(part, more, start, strict=True)], pa.list_(pa.int32()))

    @F.arrow_udf(T.ArrayType(T.IntegerType()))
    def traced(part: pa.Array, more: pa.Array, start: pa.Array, entry: pa.Array, leave: pa.Array) -> pa.Array:
        table = pieces(model)
        return pa.array([table.backtrace(*(v.as_py() for v in x)) for x in zip(part, more, start, entry, leave, strict=True)], pa.list_(pa.int32()))

    chunks = cut(texts.groupBy("key").agg(F.min("text").alias("text")).select("key", "text").mapInArrow(spread, "key string, k int, part string, more string"))
    levels = [cut(chunks.select("key", "k", matrix("part", "more").alias("m")))]
    width = (levels[0].agg(F.max("k")).first()[0] or 0) + 1
    while width > FAN:
        levels.append(cut(_level(levels[-1]).select("key", "k", _product("ms").alias("m"))))
        width = -(-width // FAN)
    starts = None
    for nodes in reversed(levels):
        held = _level(nodes).withColumn("v", F.lit(None).cast("array<double>")) if starts is None else _level(nodes).join(starts, ["key", "k"])
        starts = held.select("key", F.inline(_descend("ms", "v")))
    starts = cut(starts)
    placed = chunks.join(starts, ["key", "k"])
    maps = placed.select("key", "k", source("part", "more", "v").alias("source")).groupBy("key").agg(F.array_sort(F.collect_list(F.struct("k", "source"))).alias("maps"))
    states = cut(maps.select("key", F.inline(_states("maps"))))
    done = placed.join(states, ["key", "k"]).select("key", "k", traced("part", "more", "v", "entry", "leave").alias("ids"))
    return done.groupBy("key").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("k", "ids"))), lambda x: x.ids)).alias("ids"))


def decode_ids(table: Pieces, ids: list[int]) -> str:
    return b"".join(map(table.raw.__getitem__, ids)).decode()[1:]


def decoder(model: str = MODEL):
    """Arrow UDF: piece ids to text."""

    @F.arrow_udf(T.StringType())
    def decode(ids: pa.Array) -> pa.Array:
        table = pieces(model)
        return pa.array([decode_ids(table, x.as_py()) for x in ids], pa.string())

    return decode


def _told(table: Pieces, ids: np.ndarray, at: np.ndarray, buf: np.ndarray, offs: np.ndarray):
    """(number of pieces, SHA-256 of the ids, whether they decode to the text) of each text."""
    data, ends = table.spelled(ids)
    for (a, b), (c, d) in zip(pairwise(at), pairwise(offs), strict=True):
        again = data[ends[a] + 1 : ends[b]] if b > a else data[:0]
        yield int(b - a), hashlib.sha256(ids[a:b].tobytes()).hexdigest(), bool(np.array_equal(again, buf[c:d]))


def digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str = MODEL, chunk: int = CHUNK) -> DataFrame:
    """(id_col, n_pieces, pieces_sha256, exact) for each row; exact: decoding gives the text again. Each text is encoded once."""
    rows = _rows(docs, id_col, text_col)
    id_field = T.StructField("id", rows.schema["id"].dataType)
    kind = T.StructType([id_field, T.StructField("n_pieces", T.LongType()), T.StructField("pieces_sha256", T.StringType()), T.StructField("exact", T.BooleanType())])

    def reply(first: pa.Array, told: list[tuple]) -> pa.RecordBatch:
        n, sha, exact = zip(*told, strict=True) if told else ([], [], [])
        return pa.RecordBatch.from_arrays([first, pa.array(n, pa.int64()), pa.array(sha, pa.string()), pa.array(exact, pa.bool_())], ["id", "n_pieces", "pieces_sha256", "exact"])

    def run(batches):
        table = pieces(model)
        for batch in batches:
            yield reply(batch.column(0), [x for buf, offs, ids, at in encoded(table, batch.column(1)) for x in _told(table, ids, at, buf, offs)])

    def gathered(batches):
        table = pieces(model)
        for batch in batches:
            told = []
            for text, ids in zip(batch.column(1), batch.column(2), strict=True):
                buf, own = np.frombuffer(text.as_py().encode(), np.uint8), np.asarray(ids.values).astype(np.int32)
                told += _told(table, own, np.array([0, len(own)]), buf, np.array([0, len(buf)]))
            yield reply(batch.column(0), told)

    long = rows.where(F.length("text") > chunk).withColumn("key", F.sha2("text", 256))
    each = long.join(scan(long.select("key", "text"), model, chunk), "key").select("id", "text", "ids").mapInArrow(gathered, kind)
    return rows.where(F.length("text") <= chunk).mapInArrow(run, kind).unionByName(each).withColumnRenamed("id", id_col)
