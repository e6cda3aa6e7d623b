"""Substring deduplication by recompression of word sequences.

Goal: remove each word that lies in a window of `window` words whose word sequence also starts in a document with a smaller id.

1. Naming rounds. Every word is named by its hash. In each of four rounds a bit of the name, drawn anew per round, puts each name left or right, and
   each (left, right) pair of neighbours becomes one symbol named after the two. Names depend on content alone, so they are global without an
   exchange. Two equal names never form a pair: a run keeps its single symbols, which all bear one name, so that any part of a run is read as the whole is.
2. Interior symbols. What stands outside a substring can change at most one symbol at each side per round. Symbols of round r span up to 2^r words, so within
   a repeated window of 50 words all but the outer 1+2+4+8 = 15 words at each side are read alike everywhere. In each stretch of the inner 20 word
   positions the symbol that starts there with the least mixed name is an anchor (all of them on a tie). Every window thus has an anchor, the same in all its copies.
3. Shared symbols reveal. An anchor is keyed by its 30 words of context, which each window around it holds. A key in two documents marks candidate windows.
4. Verification. All windows around shared anchors, and only these, are named by two hashes of their 50 words (128 bits); the least document per name decides. A window without
   a shared anchor occurs in one document only, so the result is that of naming every window.

Documents with equal word sequences (SHA-256) form a class; all but the least id are covered whole and take no further part.

Defined cases: null or empty text - no words; null id - compared with nothing, nothing removed; rows that repeat an id - each row is judged by its own text, and rows of one id never
remove words from each other; equal rows get equal results. Ids are whole numbers, others are an error. Extra columns are ignored by `covered` and kept by `remove_repeats`."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import words as W
from .common import cut, number, small
from .minhash import text_hash

WINDOW, ROUNDS = 50, 4
EDGE = 2**ROUNDS - 1
INNER = WINDOW - 2 * EDGE
CONTEXT = 2 * EDGE
_MOST = np.uint64(2**64 - 1)


def parse(names: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols after all rounds: (name, first word)."""
    doc = np.repeat(np.arange(len(at) - 1), np.diff(at))
    first = np.arange(len(names))
    for r in range(ROUNDS):
        right = (W.mix(names + np.uint64(r * 2 + 1)) & np.uint64(1)).astype(bool)
        i = np.flatnonzero(~right[:-1] & right[1:] & (doc[:-1] == doc[1:]))
        keep = np.ones(len(names), bool)
        keep[i + 1] = False
        names = names.copy()
        names[i] = W.join(names[i], names[i + 1])
        names, first, doc = names[keep], first[keep], doc[keep]
    return names, first


def anchors(h: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(word position, key) of all anchors of the documents h[at[d]:at[d+1]], ascending."""
    n = len(h)
    if n < WINDOW:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    names, first = parse(h, at)
    rank = np.full(n, _MOST)
    rank[first] = np.maximum(W.mix(names), np.uint64(1)) - np.uint64(1) | np.uint64(1)
    least = np.lib.stride_tricks.sliding_window_view(rank, INNER).min(axis=1)
    start = np.arange(len(least))
    left = np.repeat(at[:-1], np.diff(at))[: len(least)]
    right = np.repeat(at[1:], np.diff(at))[: len(least)]
    least = np.where((start - EDGE >= left) & (start + INNER + EDGE <= right), least, 0).astype(np.uint64)
    padded = np.concatenate([np.zeros(INNER - 1, np.uint64), least, np.zeros(INNER - 1, np.uint64)])
    best = np.lib.stride_tricks.sliding_window_view(padded, INNER).max(axis=1)
    p = np.flatnonzero((rank == best) & (rank != _MOST))
    return p, W.grams(h, CONTEXT)[p - EDGE]


def tables(column: pa.Array):
    """(bytes, starts, ends, hashes, document boundaries) of each run of rows."""
    for row, buf, offs in W.slices(column):
        yield row, buf, *W.word_table(buf, offs)


def summaries(docs: DataFrame) -> DataFrame:
    """docs: (id, h, text). (id, h, n_words, whole, anchors): SHA-256 of the joined words, distinct anchor keys."""

    def run(batches):
        for batch in batches:
            n, whole, keys = [], [], []
            for _, buf, starts, ends, h, at in tables(batch.column(2)):
                p, key = anchors(h, at)
                cuts = np.searchsorted(p, at)
                for d in range(len(at) - 1):
                    a, b = at[d], at[d + 1]
                    n.append(int(b - a))
                    whole.append(hashlib.sha256(b" ".join(buf[starts[a] : ends[b - 1]].tobytes().split()) if b > a else b"").digest())
                    keys.append(W.signed(np.unique(key[cuts[d] : cuts[d + 1]])))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(whole, pa.binary()), W.lists(keys, pa.int64())], ["id", "h", "n_words", "whole", "anchors"])

    return docs.mapInArrow(run, "id long, h long, n_words long, whole binary, anchors array<long>")


def candidate_windows(docs: DataFrame) -> DataFrame:
    """docs: (id, node, text, shared). (name, also, id, node, pos) of each window around an anchor whose key is in shared; name and also are its two hashes."""

    def run(batches):
        for batch in batches:
            shared = batch.column(3)
            for row, _, _, _, h, at in tables(batch.column(2)):
                p, key = anchors(h, at)
                cuts, spread, other = np.searchsorted(p, at), W.grams(h, WINDOW), W.grams(W.second(h), WINDOW)
                for d in range(len(at) - 1):
                    own = slice(cuts[d], cuts[d + 1])
                    good = p[own][np.isin(W.signed(key[own]), np.array(shared[row + d].values.to_numpy(zero_copy_only=False)))]
                    mark = np.zeros(at[d + 1] - at[d] + 1, np.int32)
                    np.add.at(mark, np.maximum(good - at[d] - EDGE - INNER + 1, 0), 1)
                    np.add.at(mark, np.minimum(good - at[d] - EDGE + 1, max(at[d + 1] - at[d] - WINDOW + 1, 0)), -1)
                    pos = np.flatnonzero(np.cumsum(mark) > 0)
                    if len(pos):
                        own = [pa.array(np.full(len(pos), batch.column(k)[row + d].as_py()), pa.int64()) for k in (0, 1)]
                        yield pa.RecordBatch.from_arrays([pa.array(W.signed(spread[at[d] + pos])), pa.array(W.signed(other[at[d] + pos])), *own, pa.array(pos, pa.int32())], ["name", "also", "id", "node", "pos"])

    return docs.mapInArrow(run, "name long, also long, id long, node long, pos int")


def _spans(hits: DataFrame) -> DataFrame:
    """(node, pos array) to (node, spans): covered word ranges as flat [from, to) pairs."""

    def run(batches):
        for batch in batches:
            spans = []
            for x in batch.column(1):
                pos = np.unique(np.array(x.values.to_numpy(zero_copy_only=False)))
                gap = np.flatnonzero(np.diff(pos) > WINDOW)
                spans.append(np.stack([pos[np.r_[0, gap + 1]], pos[np.r_[gap, len(pos) - 1]] + WINDOW], axis=1).reshape(-1))
            yield pa.RecordBatch.from_arrays([batch.column(0), W.lists(spans, pa.int32())], ["node", "spans"])

    return hits.mapInArrow(run, "node long, spans array<int>")


def kept_words(docs: DataFrame) -> DataFrame:
    """docs: (id, h, text, spans). (id, h, n_removed, kept): the words outside spans, joined by one space."""

    def run(batches):
        for batch in batches:
            gone, kept = [], []
            for text, spans in zip(batch.column(2), batch.column(3), strict=True):
                words, s = (text.as_py() or "").encode().split(), spans.as_py()
                edges = [0, *s, len(words)]
                left = [w for a, b in zip(edges[::2], edges[1::2], strict=True) for w in words[a:b]]
                gone.append(len(words) - len(left))
                kept.append(b" ".join(left).decode())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(gone, pa.int64()), pa.array(kept, pa.string())], ["id", "h", "n_removed", "kept"])

    return docs.mapInArrow(run, "id long, h long, n_removed long, kept string")


def covered(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(summary, spans). summary: (id, h, n_words, whole, copy) for each row, copy = an equal word sequence has a smaller id;
    spans: (id, h, spans) for each (id, hash of the text) that is no copy and loses words."""
    texts = _texts(docs, id_col, text_col)
    rows = cut(summaries(texts))
    real = rows.where("id IS NOT NULL AND n_words > 0")
    #: Group results are written before they meet their own rows again: a join right above an aggregate can't be split where a key is hot.
    firsts = real.groupBy("n_words", "whole").agg(F.min(F.struct("id", "h")).alias("f"), F.count("*").alias("c")).select("n_words", "whole", F.col("f.id").alias("rep"), F.col("f.h").alias("first"), "c", F.monotonically_increasing_id().alias("node"))
    firsts = cut(firsts)
    met = rows.drop("anchors").join(firsts.select("n_words", "whole", "rep"), ["n_words", "whole"], "left")
    summary = met.select("id", "h", "n_words", "whole", F.coalesce(F.col("id") > F.col("rep"), F.lit(False)).alias("copy"))
    nodes = firsts.where(F.col("n_words") >= WINDOW).select(F.col("rep").alias("id"), F.col("first").alias("h"), "node")
    own = rows.where("id IS NOT NULL AND size(anchors) > 0").join(nodes, ["id", "h"]).select("id", "node", F.explode("anchors").alias("key"))
    shared = cut(own.groupBy("key").agg(F.min("id").alias("lo"), F.max("id").alias("hi")).where("lo < hi").select("key"))
    marked = cut(own.join(shared, "key").groupBy("id", "node").agg(F.collect_set("key").alias("shared")).join(nodes, ["id", "node"]))
    held = texts.join(small(marked, "32 + 8 * size(shared)"), ["id", "h"]).select("id", "node", "text", "shared")
    if firsts.where("c > 1").join(real.groupBy("id", "h").agg(F.count("*").alias("n")).where("n > 1").select("id", "h"), (F.col("rep") == F.col("id")) & (F.col("first") == F.col("h")), "left_semi").limit(1).count():
        held = held.dropDuplicates(["node"])
    windows = cut(candidate_windows(held))
    least = cut(windows.groupBy("name", "also").agg(F.min("id").alias("lo"), F.max("id").alias("hi")).where("lo < hi").select("name", "also", "lo"))
    hits = windows.join(least, ["name", "also"]).where("id > lo").groupBy("node").agg(F.collect_set("pos").alias("pos"))
    found = cut(_spans(hits))
    return summary, cut(nodes.join(small(found, "16 + 4 * size(spans)"), "node").select("id", "h", "spans"))


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(number(docs, id_col).alias("id"), text_hash(text_col).alias("h"), F.col(text_col).alias("text"))


def digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_words, n_removed, kept_sha256) for each row."""
    summary, spans = covered(docs, id_col, text_col)
    lasting = small(spans, "24 + 4 * size(spans)")
    left = kept_words(_texts(docs, id_col, text_col).join(lasting, ["id", "h"])).select("id", "h", "n_removed", F.sha2("kept", 256).alias("sha")).distinct()
    whole = F.lower(F.hex("whole"))
    copied = F.col("copy") & (F.col("n_words") >= WINDOW)
    return summary.join(left, ["id", "h"], "left").select(
        F.col("id").alias(id_col), "n_words",
        F.when(copied, F.col("n_words")).when(F.col("copy"), 0).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(copied, F.sha2(F.lit(""), 256)).when(F.col("copy"), whole).otherwise(F.coalesce("sha", whole)).alias("kept_sha256"))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without the covered words: texts that lose words come back joined by one space, others as they are; documents that lose all their words go."""
    summary, spans = covered(docs, id_col, text_col)
    gone = cut(summary.where(F.col("copy") & (F.col("n_words") >= WINDOW)).select("id", "h", F.array(F.lit(0), F.col("n_words").cast("int")).alias("spans")).distinct())
    cuts = small(spans.unionByName(gone), "24 + 4 * size(spans)").withColumnsRenamed({"id": "__id", "h": "__h", "spans": "__spans"})
    inner = F.split(F.trim(F.regexp_replace(F.col(text_col), r"[\x20\x09-\x0D]+", " ")), " ")
    edges = F.concat(F.array(F.lit(0)), "__spans", F.array(F.size("__words")))
    pieces = F.flatten(F.transform(F.sequence(F.lit(0), (F.size("__spans") / 2).cast("int")), lambda i: F.slice("__words", edges[2 * i] + 1, edges[2 * i + 1] - edges[2 * i])))
    joined = docs.join(cuts, (number(docs, id_col) == F.col("__id")) & (text_hash(text_col) == F.col("__h")), "left").withColumn("__words", F.when(F.col("__spans").isNotNull(), inner))
    text = F.when(F.col("__spans").isNull(), F.col(text_col)).otherwise(F.array_join(pieces, " "))
    return joined.withColumn("__new", text).where(~(F.col("__spans").isNotNull() & (F.col("__new") == ""))).select(*[F.col("__new").alias(c) if c == text_col else F.col(c) for c in docs.columns])
