"""Personal data: base patterns, and bootstrapped contextual extraction of what they miss.

Seeds are the base matches (e-mail, IP address, payment card, phone). The two words before an identifier-like token (one with '@' or four digits) form its lexical pattern; a base match counts
as one word, named by its kind, so each stretch of a text belongs to few patterns, however many matches one token holds. Patterns and
token strings make a bipartite graph, aggregated over the whole corpus. Spark scores it in rounds: a pattern's confidence in a kind is the smoothed mean score of its distinct instances; a
token string that is no seed gets, damped, the noisy-or of its patterns. Patterns with enough confidence and enough distinct seeds then mark their other instances, as kind context_<kind>.

Defined cases: null or empty text has no spans; offsets count code points, ends exclusive; repeated rows are rows of their own with equal results; extra columns are ignored by `find`
and kept by `redact`. All matchers are linear in the length of the text."""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, small

KINDS = ("email", "ip", "card", "phone")
ROUNDS, DAMPING, SMOOTHING, CONFIDENT, SUPPORT = 3, 0.8, 1.0, 0.5, 3

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9]++(?:\.[0-9]++)*+")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_TOKEN = re.compile(r"[^\s]*+")
_LIKELY = re.compile(r"[@0-9]")
_TRIM = ".,;:!?()\"'<>[]{}|*#"


def luhn(digits: str) -> bool:
    odd = sum(int(d) for d in digits[-1::-2])
    return (odd + sum((0, 2, 4, 6, 8, 1, 3, 5, 7, 9)[int(d)] for d in digits[-2::-2])) % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, end, kind number), by start, then kind: leftmost non-overlapping matches of each kind, failing ones dropped without another try."""
    out, last, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            out.append((start, m.end(), 0))
            last = m.end()
        else:
            last = at + 1
        at = text.find("@", last)
    if _DIGIT.search(text):
        for m in _DOTTED.finditer(text):
            if m[0].count(".") >= 3:
                begin, parts = m.start(), m[0].split(".")
                for i in range(0, len(parts) - 3, 4):
                    four = parts[i : i + 4]
                    size = sum(map(len, four)) + 3
                    if all(len(v := p.lstrip("0")) <= 3 and int(v or "0") <= 255 for p in four):
                        out.append((begin, begin + size, 1))
                    begin += size + 1
        for m in _CARD.finditer(text):
            if m.end() - m.start() >= 14 and 14 <= len(d := m[0].replace(" ", "").replace("-", "")) <= 19 and luhn(d):
                out.append((m.start(), m.end(), 2))
        if "+" in text:
            for m in _PHONE.finditer(text):
                if 10 <= sum("0" <= c <= "9" for c in m[0]) <= 15:
                    out.append((m.start(), m.end(), 3))
    return sorted(out, key=lambda s: (s[0], s[2]))


def merged(base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Base spans by start, those that overlap as one (of the first one's kind)."""
    out: list[tuple[int, int, int]] = []
    for s, e, k in base:
        if out and s < out[-1][1]:
            out[-1] = out[-1][0], max(out[-1][1], e), out[-1][2]
        else:
            out.append((s, e, k))
    return out


def _before(text: str, start: int, spans: list[tuple[int, int, int]], i: int) -> str:
    """The two words before a position, lowered: its lexical pattern. spans[:i] are the merged base spans that end by start."""
    words: list[str] = []
    end = start
    while len(words) < 2 and end > 0:
        floor = spans[i - 1][1] if i else 0
        while end > floor and text[end - 1].isspace():
            end -= 1
        begin = end
        while begin > floor and not text[begin - 1].isspace():
            begin -= 1
        if begin < end:
            words.append(text[begin:end].lower())
            end = begin
        elif i:
            i -= 1
            words.append(f"<{KINDS[spans[i][2]]}>")
            end = spans[i][0]
        else:
            break
    return " ".join(reversed(words))


def mentions(text: str, base: list[tuple[int, int, int]]):
    """(start, end, pattern, instance, kind number or -1) of base spans and of the other identifier-like tokens."""
    taken, i = merged(base), 0
    for s, e, k in base:
        while i < len(taken) and taken[i][1] <= s:
            i += 1
        if s == taken[i][0]:
            pattern = _before(text, s, taken, i)
        yield s, e, pattern, text[s:e], k  # a span within another shares its pattern
    i, reached = 0, -1
    for m in _LIKELY.finditer(text):
        if m.start() < reached:
            continue
        begin = m.start()
        while begin > max(reached, 0) and not text[begin - 1].isspace():
            begin -= 1
        reached = _TOKEN.match(text, m.start()).end()
        token = text[begin:reached]
        s = begin + len(token) - len(token.lstrip(_TRIM))
        e = begin + len(token.rstrip(_TRIM))
        if e - s < 5 or not ("@" in text[s:e] or sum("0" <= c <= "9" for c in text[s:e]) >= 4):
            continue
        while i < len(taken) and taken[i][1] <= s:
            i += 1
        if i < len(taken) and taken[i][0] < e:
            continue
        yield s, e, _before(text, s, taken, i), text[s:e], -1


def scan(docs: DataFrame) -> DataFrame:
    """docs: (id, text). One row for each row: id, row key, base spans and mentions (pattern and instance by hash)."""
    kind = "id long, h long, base array<struct<s:int,e:int,k:int>>, seen array<struct<s:int,e:int,p:string,x:string,k:int>>"
    types = pa.list_(pa.struct([("s", pa.int32()), ("e", pa.int32()), ("k", pa.int32())])), pa.list_(pa.struct([("s", pa.int32()), ("e", pa.int32()), ("p", pa.string()), ("x", pa.string()), ("k", pa.int32())]))

    def run(batches):
        for batch in batches:
            base, seen = [], []
            for t in batch.column(2):
                text = t.as_py() or ""
                spans = base_spans(text)
                base.append([{"s": s, "e": e, "k": k} for s, e, k in spans])
                seen.append([{"s": s, "e": e, "p": p, "x": x, "k": k} for s, e, p, x, k in mentions(text, spans)])
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), batch.column(1), pa.array(base, types[0]), pa.array(seen, types[1])], ["id", "h", "base", "seen"])

    return docs.mapInArrow(run, kind)


def confident_patterns(seen: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """seen: (p, x, k). (p, kind, confidence) of the patterns that may mark unseen instances."""
    edges = cut(seen.where("p <> ''").groupBy(F.xxhash64("p").alias("p"), F.xxhash64("x").alias("x")).agg(F.max("k").alias("k")))
    size = edges.groupBy("p").agg(F.count("*").alias("n"))
    seeds = edges.where("k >= 0").groupBy("x").agg(F.max("k").alias("kind")).select("x", "kind", F.lit(1.0).alias("score"))
    scores, patterns = cut(seeds), None
    for _ in range(rounds):
        found = edges.join(scores, "x").groupBy("p", "kind").agg(F.sum("score").alias("s"), F.sum((F.col("k") >= 0).cast("int")).alias("support"))
        best = found.groupBy("p").agg(F.max_by(F.struct("kind", "s", "support"), F.struct("s", "kind")).alias("b")).select("p", "b.*")
        patterns = cut(best.join(size, "p").select("p", "kind", "support", (F.col("s") / (F.col("n") + SMOOTHING)).alias("confidence")))
        doubt = F.greatest(1 - F.col("confidence"), F.lit(1e-9))
        lent = edges.join(patterns, "p").groupBy("x", "kind").agg((1 - F.exp(F.sum(F.log(doubt)))).alias("c"))
        top = lent.groupBy("x").agg(F.max_by(F.struct("kind", "c"), F.struct("c", "kind")).alias("b")).select("x", F.col("b.kind").alias("kind"), (F.col("b.c") * DAMPING).alias("score"))
        scores = cut(top.join(seeds.select("x"), "x", "left_anti").unionByName(seeds))
    return patterns.where((F.col("confidence") >= CONFIDENT) & (F.col("support") >= SUPPORT)).select("p", "kind", "confidence")


def _shape(kind: Column, x: Column) -> Column:
    """A context match has the kind's make-up: '@' for e-mail, dots for addresses, at least seven digits for numbers."""
    digits = F.regexp_count(x, F.lit("[0-9]"))
    return F.when(kind == 0, F.contains(x, F.lit("@"))).when(kind == 1, digits >= 4).otherwise(digits >= 7)


def spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, h, base, extra) for each row; h is a hash of the text; extra: spans that contexts add, with the kind they are taken for."""
    rows = cut(scan(docs.select(F.col(id_col).alias("id"), F.xxhash64(F.coalesce(text_col, F.lit(""))).alias("h"), F.col(text_col).alias("text"))))
    each = rows.select("id", "h", F.inline("seen"))
    sure = confident_patterns(each.select("p", "x", "k"))
    open_ = each.where("k < 0").withColumn("px", F.xxhash64("p")).join(sure.withColumnRenamed("p", "px"), "px").where(_shape(F.col("kind"), F.col("x")))
    extra = open_.groupBy("id", "h").agg(F.collect_set(F.struct("s", "e", F.col("kind").alias("k"))).alias("extra"))
    out = rows.select("id", "h", "base").join(small(extra, "24 + 16 * size(extra)"), ["id", "h"], "left")
    return out.select("id", "h", "base", F.coalesce("extra", F.array().cast("array<struct<s:int,e:int,k:int>>")).alias("extra"))


def _count(kind: int) -> Column:
    return F.size(F.filter("base", lambda x: x.k == kind)).cast("long")


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_context) for each row."""
    names = F.array(*map(F.lit, (*KINDS, *(f"context_{k}" for k in KINDS))))

    def written(column: Column) -> Column:
        return F.array_join(F.transform(F.array_sort(F.transform(column, lambda x: F.struct(x.s.alias("s"), x.k.alias("k"), x.e.alias("e")))), lambda x: F.concat_ws(":", F.get(names, x.k), x.s.cast("string"), x.e.cast("string"))), ",")

    moved = F.transform("extra", lambda x: F.struct(x.s.alias("s"), x.e.alias("e"), (x.k + len(KINDS)).alias("k")))
    counts = [_count(i).alias(f"n_{k}") for i, k in enumerate(KINDS)]
    return spans(docs, id_col, text_col).select(F.col("id").alias(id_col), *counts, F.sha2(written(F.col("base")), 256).alias("base_sha256"), written(F.concat("base", moved)).alias("spans"), F.size("extra").cast("long").alias("n_context"))


@F.arrow_udf(T.StringType())
def _masked(text: pa.Array, extra: pa.Array) -> pa.Array:
    out = []
    for t, x in zip(text, extra, strict=True):
        t, added = t.as_py(), x.as_py() or []
        if t:
            end = len(t)
            for s, e, k in sorted([*base_spans(t), *((y["s"], y["e"], y["k"]) for y in added)], key=lambda v: (-v[0], -v[1])):
                if e <= end:
                    t, end = f"{t[:s]}[{KINDS[k].upper()}]{t[e:]}", s
                elif s < end:  # overlaps what is masked already: the rest of it goes as well
                    t, end = t[:s] + t[end:], s
        out.append(t)
    return pa.array(out, pa.string())


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with each span replaced by its kind in brackets."""
    found = spans(docs, id_col, text_col).where("size(extra) > 0").groupBy("id", "h").agg(F.max("extra").alias("__extra")).withColumnsRenamed({"id": "__id", "h": "__h"})
    held = docs.join(small(found, "24 + 16 * size(__extra)"), F.col(id_col).eqNullSafe(F.col("__id")) & (F.xxhash64(F.coalesce(text_col, F.lit(""))) == F.col("__h")), "left")
    return held.select(*[_masked(F.col(c), F.col("__extra")).alias(c) if c == text_col else F.col(c) for c in docs.columns])
