"""Secret scan, by DataFrame functions only: base patterns and a randomness test battery.

Candidates are maximal runs of 20 or more of [A-Za-z0-9+/_=-] that hold a digit and a letter and overlap no base span. For the smallest alphabet that explains a candidate (hex 16, base32, lower or upper alphanumeric 36,
alphanumeric 62, base64), three tests of the hypothesis "independent uniform symbols" are made: chi-squared of the symbol counts (Wilson-Hilferty), runs above and below the middle of the
alphabet, and lag-1 serial correlation; the least of the three p-values, times three, is the candidate's.

False-discovery control: a small p-value is a discovery of structure, and within each length class the step-up rule at level FDR, over all candidates of all documents, decides which count; short candidates are
thus held against short ones, whose tests have less power. What is not found structured is reported as kind `random`.

Positions: the pieces between matches and the matches give all offsets by prefix sums inside the row, so no row is exploded or moved.

Defined cases: null or empty text has no spans; offsets count code points, ends exclusive; repeated rows get equal results; a null id stays; extra columns are ignored."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut

KINDS = ("assign", "access", "hex", "random")
FDR, LENGTH_CLASSES, BINS = 0.1, (28, 40, 64, 128), 400


def _either(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


ASSIGN = "(" + "|".join(map(_either, ("password", "passwd", "secret", "token"))) + f"|{_either('api')}_?{_either('key')})" + r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS, HEX, RUN = "AKIA[A-Z0-9]+", "[0-9a-f]{32,}", "[A-Za-z0-9+/_=-]{20,}"
_DIGITS, _LOWER, _UPPER = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def bound(value: Column, use) -> Column:
    """use(value), with value computed once: a column that a lambda refers to would be computed for each element."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _prefix_sums(x: Column) -> Column:
    """Sums before each element, in two levels of blocks of 64, so that an element costs at most 128 steps, and one of 4096 blocks one more."""
    total = lambda a: F.aggregate(a, F.lit(0), lambda s, v: s + v)
    blocks = lambda a: F.transform(F.sequence(F.lit(0), F.floor((F.size(a) - 1) / 64).cast("int")), lambda b: total(F.slice(a, b * 64 + 1, 64)))
    upto = lambda a, i: total(F.slice(a, (i - i % 64) + 1, i % 64))

    def sums(x: Column, small: Column, large: Column, before: Column) -> Column:
        return F.transform(F.sequence(F.lit(0), F.size(x) - 1), lambda i: F.element_at(before, (F.floor(i / 4096) + 1).cast("int")) + upto(small, F.floor(i / 64).cast("int")) + upto(x, i))

    def first(large: Column) -> Column:
        return F.transform(F.sequence(F.lit(0), F.size(large) - 1), lambda b: total(F.slice(large, F.lit(1), b)))

    return bound(x, lambda x: bound(blocks(x), lambda small: bound(blocks(small), lambda large: bound(first(large), lambda before: sums(x, small, large, before)))))


def _add_matches(df: DataFrame, name: str, pattern: str, group: int) -> DataFrame:
    """Adds column name: array of (s, e, g) of the leftmost non-overlapping matches, g their group; null where there are none."""
    p, held = F.lit(pattern), F.col("__text").rlike(pattern)
    at = lambda c, i: F.element_at(c, i)

    def spans(m: Column, g: Column, gap: Column, both: Column, sums: Column) -> Column:
        return F.transform(F.sequence(F.lit(1), F.size(m)), lambda i: F.struct((at(sums, i) + at(gap, i)).alias("s"), (at(sums, i) + at(both, i)).alias("e"), at(g, i).alias("g")))

    def placed(m: Column, g: Column, gap: Column) -> Column:
        both = F.zip_with(F.slice(gap, F.lit(1), F.size(m)), m, lambda a, b: a + F.length(b))
        return bound(both, lambda both: bound(_prefix_sums(both), lambda sums: spans(m, g, gap, both, sums)))

    gaps = F.transform(F.split("__text", pattern, -1), lambda x: F.length(x))
    found = bound(F.regexp_extract_all("__text", p, F.lit(0)), lambda m: bound(F.regexp_extract_all("__text", p, F.lit(group)), lambda g: bound(gaps, lambda gap: placed(m, g, gap))))
    return df.withColumn(name, F.when(held, found))


def _rank(values: Column, x: Column, own: bool) -> Column:
    """How many of ascending values are below x (own: or equal to it), by bisection."""
    steps = F.lit(np.array([1 << i for i in reversed(range(31))], dtype=np.int32))
    fits = lambda v: (v <= x) if own else (v < x)
    return F.aggregate(F.filter(steps, lambda s: s <= F.size(values)), F.lit(0), lambda at, s: F.when((at + s <= F.size(values)) & F.coalesce(fits(F.get(values, at + s - 1)), F.lit(False)), at + s).otherwise(at))


def _kind(column: str, kind: int, least: int) -> Column:
    found = F.transform(F.filter(column, lambda x: F.length(x.g) >= least), lambda x: F.struct(x.s.alias("s"), F.lit(kind).alias("k"), x.e.alias("e")))
    return F.coalesce(found, F.array().cast("array<struct<s:int,k:int,e:int>>"))


def _count(kind: int) -> Column:
    return F.size(F.filter("base", lambda x: x.k == kind)).cast("long")


def _tail(z: Column) -> Column:
    """Upper tail of the normal distribution (logistic form, within 2e-4)."""
    z = F.least(F.greatest(z, F.lit(-30.0)), F.lit(30.0))
    return 1 / (1 + F.exp(1.5976 * z + 0.07056 * z * z * z))


def tested(token: Column) -> Column:
    """Struct (n, p) of a candidate string."""
    raw = F.translate(F.rtrim(token, F.lit("=")), "-_", "+/")
    forms = [
        (lambda v: v.rlike("^([0-9a-f]+|[0-9A-F]+)$"), F.lower, _DIGITS + "abcdef"),
        (lambda v: v.rlike("^[A-Z2-7]+$"), lambda v: v, _UPPER + "234567"),
        (lambda v: v.rlike("^[0-9A-Za-z]+$") & ((v == F.lower(v)) | (v == F.upper(v))), F.lower, _DIGITS + _LOWER),
        (lambda v: v.rlike("^[0-9A-Za-z]+$"), lambda v: v, _DIGITS + _UPPER + _LOWER),
    ]
    code, alphabet = raw, F.lit(_UPPER + _LOWER + _DIGITS + "+/")
    for fits, form, letters in reversed(forms):
        code, alphabet = F.when(fits(raw), form(raw)).otherwise(code), F.when(fits(raw), F.lit(letters)).otherwise(alphabet)
    state = F.transform(F.array(F.struct(code.alias("code"), alphabet.alias("a"))), lambda x: F.struct(
        F.length(x.code).alias("n"), F.length(x.a).alias("k"),
        F.aggregate(F.split(x.a, ""), F.lit(0.0), lambda s, c: s + F.pow((F.length(x.code) - F.length(F.replace(x.code, c, F.lit("")))).cast("double"), F.lit(2))).alias("squares"),
        F.transform(F.split(x.code, ""), lambda c: F.call_function("locate", c, x.a).cast("double")).alias("v")))

    def judge(x: Column) -> Column:
        n, k = x.n.cast("double"), x.k.cast("double")
        spread = 2 / (9 * (k - 1))
        z1 = (F.pow((k / n * x.squares - n) / (k - 1), F.lit(1 / 3)) - (1 - spread)) / F.sqrt(spread)
        steps = F.sequence(F.lit(1), x.n - 1)
        turns = F.aggregate(steps, F.lit(0.0), lambda s, i: s + F.when((F.element_at(x.v, i) > k / 2) != (F.element_at(x.v, i + 1) > k / 2), 1.0).otherwise(0.0))
        z2 = F.abs(turns - (n - 1) / 2) / (F.sqrt(n - 1) / 2)
        middle = (k + 1) / 2
        z3 = F.abs(F.aggregate(steps, F.lit(0.0), lambda s, i: s + (F.element_at(x.v, i) - middle) * (F.element_at(x.v, i + 1) - middle))) * 12 / (k * k - 1) / F.sqrt(n - 1)
        return F.struct(x.n.alias("n"), F.least(F.lit(1.0), 3 * F.least(_tail(z1), 2 * _tail(z2), 2 * _tail(z3))).alias("p"))

    return F.element_at(F.transform(state, judge), 1)


def scan(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, base, tried): base spans (s, k, e) in order, and the other candidates with length class and binned p-value."""
    df = docs.select(F.col(id_col).alias("id"), F.coalesce(text_col, F.lit("")).alias("__text"))
    for name, pattern, group in (("assign", ASSIGN, 2), ("access", ACCESS, 0), ("hex", HEX, 0), ("run", RUN, 0)):
        df = _add_matches(df, name, pattern, group)
    df = df.withColumn("base", F.array_sort(F.concat(_kind("assign", 0, 8), _kind("access", 1, 16), _kind("hex", 2, 32))))
    mixed = lambda x: x.g.rlike("[0-9]") & x.g.rlike("[A-Za-z]") & (F.length(F.rtrim(x.g, F.lit("="))) >= 20)
    #: A run is free if as many base spans end by its start as start before its end.
    begins, ends = F.transform("base", lambda b: b.s), F.array_sort(F.transform("base", lambda b: b.e))
    free = lambda runs: bound(begins, lambda bs: bound(ends, lambda es: F.filter(runs, lambda x: _rank(bs, x.e, False) == _rank(es, x.s, True))))
    df = df.withColumn("free", free(F.filter("run", mixed))).withColumn("judged", F.transform("free", lambda x: F.struct(x.s.alias("s"), x.e.alias("e"), tested(x.g).alias("t"))))
    tried = lambda x: F.struct(x.s.alias("s"), x.e.alias("e"), sum((F.when(x.t.n >= c, 1).otherwise(0) for c in LENGTH_CLASSES), F.lit(0)).alias("c"), F.least(F.floor(-F.log10(F.greatest(x.t.p, F.lit(1e-300))) * 20), F.lit(BINS - 1)).cast("int").alias("bin"))
    return df.select("id", "base", F.coalesce(F.transform("judged", tried), F.array().cast("array<struct<s:int,e:int,c:int,bin:int>>")).alias("tried"))


def thresholds(tried: DataFrame, level: float = FDR) -> dict[int, int]:
    """Of each length class the least bin that counts as structured; tried: (c, bin). At most BINS rows per class reach the driver."""
    found: dict[int, list] = {}
    for r in tried.groupBy("c", "bin").agg(F.count("*").alias("n")).collect():
        found.setdefault(r["c"], []).append((r["bin"], r["n"]))
    out = {}
    for c, bins in found.items():
        total, rank, out[c] = sum(n for _, n in bins), 0, BINS
        for b, n in sorted(bins, reverse=True):
            rank += n
            if math.pow(10, -b / 20) <= level * rank / total:
                out[c] = b
    return out


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", level: float = FDR) -> DataFrame:
    """(id_col, n_assign, n_access, n_hex, base_sha256, spans, n_random) for each row."""
    rows = cut(scan(docs, id_col, text_col))
    from_bin = thresholds(rows.select(F.inline("tried")).select("c", "bin"), level)

    def limit(c: Column) -> Column:
        out = F.lit(BINS)
        for size, least in from_bin.items():
            out = F.when(c == size, least).otherwise(out)
        return out

    added = F.transform(F.filter("tried", lambda x: x.bin < limit(x.c)), lambda x: F.struct(x.s.alias("s"), F.lit(3).alias("k"), x.e.alias("e")))
    names = F.array(*map(F.lit, KINDS))
    written = lambda c: F.array_join(F.transform(c, lambda x: F.concat_ws(":", F.get(names, x.k), x.s.cast("string"), x.e.cast("string"))), ",")
    counts = [_count(i).alias(f"n_{KINDS[i]}") for i in range(3)]
    return rows.withColumn("added", added).select(F.col("id").alias(id_col), *counts, F.sha2(written(F.col("base")), 256).alias("base_sha256"), written(F.array_sort(F.concat("base", "added"))).alias("spans"), F.size("added").cast("long").alias("n_random"))
