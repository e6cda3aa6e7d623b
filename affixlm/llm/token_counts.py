"""Token counts that follow edits.

A text is cut into leaves of about LEAF code points, only at places where any context gives a pre-token boundary: before white space that follows another character. So the byte-pair
count of a text is the sum of its leaves' counts. Per document a segment tree (an array of twice the leaf count, rounded up to a power of two) holds lengths and counts of subtrees.

An edit (start, end, replacement), in code points, finds its leaves by descending the length tree, takes in one leaf more at each side where the edit touches its edge, cuts the new
stretch into leaves again, counts those alone, and updates sums on the paths to the root; if the number of leaves changes, leaf counts are moved and only sums are rebuilt.

Defined cases: null text counts as empty, without leaves; offsets beyond the text are clipped; edits of a document are applied from the last to the first, on offsets of
the text they are given for, and must not overlap; rows without edits keep their counts; extra columns are ignored."""

from __future__ import annotations

import base64
import re
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import number

RANKS = "/opt/tokenizers/byte_bpe_50k.tiktoken"
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
LEAF = 256
_PLACE = re.compile(r"(?<=\S)\s")


@lru_cache(2)
def encoding(path: str):
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})


def leaves(text: str, size: int = LEAF) -> list[str]:
    out, a = [], 0
    while a < len(text):
        m = _PLACE.search(text, a + size)
        b = m.start() if m else len(text)
        out.append(text[a:b])
        a = b
    return out


class Tree:
    """Leaf lengths and token counts with their subtree sums."""

    def __init__(self, lengths: list[int], counts: list[int]):
        self.n = len(lengths)
        self.width = 1 << max(self.n - 1, 0).bit_length()
        pad = [0] * (self.width - self.n)
        self.length = [0] * self.width + lengths + pad
        self.count = [0] * self.width + counts + pad
        for i in range(self.width - 1, 0, -1):
            self._sum(i)

    def _sum(self, i: int) -> None:
        self.length[i] = self.length[2 * i] + self.length[2 * i + 1]
        self.count[i] = self.count[2 * i] + self.count[2 * i + 1]

    @property
    def total(self) -> int:
        return self.count[1] if self.n else 0

    def find(self, at: int) -> tuple[int, int]:
        """The leaf that holds position at (the last one beyond the end) and where it starts."""
        i, start = 1, 0
        while i < self.width:
            i *= 2
            if at - start >= self.length[i] and self.length[i + 1]:
                start += self.length[i]
                i += 1
        return i - self.width, start

    def replace(self, a: int, b: int, lengths: list[int], counts: list[int]) -> None:
        """Leaves a..b-1 become the given ones."""
        if len(lengths) == b - a:
            for k, (x, y) in enumerate(zip(lengths, counts, strict=True), a + self.width):
                self.length[k], self.count[k] = x, y
            level = {k // 2 for k in range(a + self.width, b + self.width)}
            while level and 0 not in level:
                for i in level:
                    self._sum(i)
                level = {i // 2 for i in level}
        else:
            own = slice(self.width, self.width + self.n)
            old, tokens = self.length[own], self.count[own]
            self.__init__(old[:a] + lengths + old[b:], tokens[:a] + counts + tokens[b:])


class Counter:
    def __init__(self, path: str, size: int = LEAF):
        self.encode, self.size = encoding(path).encode_ordinary, size

    def count(self, text: str) -> tuple[list[int], list[int]]:
        """Lengths and token counts of the leaves."""
        parts = leaves(text, self.size)
        return [len(p) for p in parts], [len(self.encode(p)) for p in parts]

    def build(self, text: str) -> Tree:
        return Tree(*self.count(text))

    def edit(self, tree: Tree, text: str, start: int, end: int, new: str) -> tuple[str, int]:
        """Applies an edit to tree; the new text and how many code points were encoded again."""
        start = min(max(start, 0), len(text))
        end = min(max(end, start), len(text))
        after = text[:start] + new + text[end:]
        if not tree.n:
            parts, a, b = leaves(after, self.size), 0, 0
        else:
            a, left = tree.find(max(start - 1, 0))
            b, last = tree.find(end)
            right = last + tree.length[tree.width + b]
            if start - left <= 1 and a:  # the character before the edit starts its leaf: that boundary may go
                a -= 1
                left -= tree.length[tree.width + a]
            parts, b = leaves(after[left : right + len(new) - (end - start)], self.size), b + 1
        tree.replace(a, b, [len(p) for p in parts], [len(self.encode(p)) for p in parts])
        return after, sum(map(len, parts))


_EDITS = "array<struct<start:int,end:int,new:string>>"
_KEPT = "id long, text string, n_tokens long, lengths array<int>, counts array<int>"
_KINDS = "id long, n_tokens long, n_edited long, n_leaves long, encoded_again long, lengths array<int>, counts array<int>"


def build(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", edits: Column | None = None, path: str = RANKS, size: int = LEAF) -> DataFrame:
    """(id_col, text, n_tokens, lengths, counts[, edits]) for each row: the leaves of its tree, to be kept as a table and given to `apply_edits`."""
    edited = ["edits"] if edits is not None else []
    rows = docs.select(number(docs, id_col).alias("id"), F.coalesce(text_col, F.lit("")).alias("text"), *(edits.cast(_EDITS).alias(c) for c in edited))

    def run(batches):
        counter = Counter(path, size)
        for batch in batches:
            kept = [counter.count(text.as_py()) for text in batch.column(1)]
            columns = [batch.column(0), batch.column(1), pa.array([sum(c) for _, c in kept], pa.int64()), *(pa.array([k[i] for k in kept], pa.list_(pa.int32())) for i in (0, 1))]
            names = ["id", "text", "n_tokens", "lengths", "counts"]
            yield pa.RecordBatch.from_arrays([*columns, *(batch.column(2) for _ in edited)], [*names, *edited])

    return rows.mapInArrow(run, _KEPT + "".join(f", {c} {_EDITS}" for c in edited)).withColumnRenamed("id", id_col)


def apply_edits(kept: DataFrame, edits: Column, id_col: str = "doc_id", path: str = RANKS, size: int = LEAF, with_text: bool = False) -> DataFrame:
    """Edits on rows of `build` (or on earlier results of this function with_text, whose n_edited and text they take): only leaves that an edit touches are encoded.

    (id_col, n_tokens, n_edited, n_leaves, encoded_again, lengths, counts[, text]); n_tokens is the count before, lengths and counts are the leaves after. Null edits count as none."""
    changes = F.coalesce(edits.cast(_EDITS), F.array().cast(_EDITS))
    rows = kept.select(number(kept, id_col).alias("id"), F.coalesce("text", F.lit("")).alias("text"), "lengths", "counts", changes.alias("edits"))

    def run(batches):
        counter = Counter(path, size)
        for batch in batches:
            found = []
            for text, lengths, counts, changes in zip(*(batch.column(k) for k in range(1, 5)), strict=True):
                text, again, tree = text.as_py(), 0, Tree(lengths.as_py(), counts.as_py())
                first, n = tree.total, tree.n
                for e in sorted(changes.as_py(), key=lambda e: (e["start"], e["end"]), reverse=True):
                    text, more = counter.edit(tree, text, e["start"], e["end"], e["new"] or "")
                    again += more
                own = slice(tree.width, tree.width + tree.n)
                found.append((first, tree.total, n, again, tree.length[own], tree.count[own], text))
            columns = list(zip(*found, strict=True)) or [[]] * 7
            made = [batch.column(0), *(pa.array(columns[k], pa.int64()) for k in range(4)), *(pa.array(columns[k], pa.list_(pa.int32())) for k in (4, 5))]
            names = ["id", "n_tokens", "n_edited", "n_leaves", "encoded_again", "lengths", "counts"]
            yield pa.RecordBatch.from_arrays([*made, *([pa.array(columns[6], pa.string())] if with_text else [])], [*names, *(["text"] if with_text else [])])

    return rows.mapInArrow(run, _KINDS + (", text string" if with_text else "")).withColumnRenamed("id", id_col)


def count(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", edits: Column | None = None, path: str = RANKS, size: int = LEAF) -> DataFrame:
    """(id_col, n_tokens, n_edited, n_leaves, encoded_again, lengths, counts) for each row: trees built, then edited, without a table between.

    edits: a column of array<struct<start, end, new>>; lengths and counts are the leaves after them."""
    none = F.array().cast(_EDITS)
    return apply_edits(build(docs, id_col, text_col, none if edits is None else F.coalesce(edits.cast(_EDITS), none), path, size), F.col("edits"), id_col, path, size)


def sample_edits(text_col: str) -> Column:
    """Two edits of every text: its middle 40 code points become its first 24, and a line is put in at one quarter."""
    t = F.coalesce(text_col, F.lit(""))
    n = F.length(t)
    middle, quarter = F.floor(n / 2).cast("int"), F.floor(n / 4).cast("int")
    return F.array(F.struct(middle.alias("start"), (middle + 40).alias("end"), F.substring(t, 1, 24).alias("new")), F.struct(quarter.alias("start"), quarter.alias("end"), F.lit("\nA line's been put in.").alias("new")))
