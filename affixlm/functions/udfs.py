"""The segmenter as SQL functions: a scalar Arrow UDF, a table function and a grouped aggregate."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from affixlm.operators.decode import Model
from affixlm.operators.kernel import decode

SPLIT = T.StructType([T.StructField("prefixes", T.ArrayType(T.StringType())), T.StructField("stem", T.StringType()), T.StructField("suffixes", T.ArrayType(T.StringType()))])


def segment(model: Model, lang: str):
    """Arrow UDF: a word's best split on its own."""

    @F.arrow_udf(SPLIT)
    def segment_word(words: pa.Array) -> pa.Array:
        lattice, t = model.of(lang)
        out = []
        for w in words.to_pylist():
            c = decode([w], lattice, t, t.fraction, 1)[0][1][0] if w else ((), w, ())
            out.append({"prefixes": list(c[0]), "stem": c[1], "suffixes": list(c[2])})
        return pa.array(out, pa.struct([("prefixes", pa.list_(pa.string())), ("stem", pa.string()), ("suffixes", pa.list_(pa.string()))]))

    return segment_word


def splits(model: Model, lang: str):
    """Table function: one row per candidate split of a word, with its score on its own."""

    class Splits:
        def eval(self, word: str) -> Iterator[tuple]:
            lattice, t = model.of(lang)
            for c in lattice(word) if word else ():
                a, b, s = "<s>", "<s>", 0.0 if c[4] else t.fraction
                for m in c[3]:
                    s += t(a, b, m)
                    a, b = b, m
                yield " ".join(x + "#" for x in c[0]), c[1], " ".join("+" + x for x in c[2]), round(s, 6)

    return F.udtf(Splits, returnType="prefix_run string, stem string, suffix_run string, score double")


def _borders(split: str) -> set[int]:
    at, out = 0, set()
    for m in split.replace("#", "").replace("+", "").split(" ")[:-1]:
        at += len(m)
        out.add(at)
    return out


@F.pandas_udf(T.DoubleType())
def border_f1(predicted: pd.Series, gold: pd.Series) -> float:
    """Grouped aggregate: F1 of morpheme borders."""
    hit = total = 0
    for p, g in zip(predicted, gold, strict=True):
        x, y = _borders(p), _borders(g)
        hit, total = hit + len(x & y), total + len(x) + len(y)
    return 2 * hit / total if total else 0.0


def register(spark: SparkSession, model: Model, lang: str) -> None:
    spark.udf.register("segment_word", segment(model, lang))
    spark.udtf.register("splits", splits(model, lang))
