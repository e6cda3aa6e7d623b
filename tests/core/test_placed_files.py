"""Placed sentences lie in files of a bounded size, in order, and a language alone is placed as among all."""

import os

import pytest
from pyspark.sql import functions as F

from affixlm.operators import split

SF = "/root/testdata/sf0.001"


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_many_files_and_one_language(spark, monkeypatch):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    want = split.place(docs).where("lang = 'en'").cache()
    monkeypatch.setattr(split, "LEAST", 100)
    got = split.place(docs.where("lang = 'en'"))
    sizes = got.groupBy(F.input_file_name().alias("f")).agg(F.count("*").alias("n"), F.min("start").alias("a"), F.max("start").alias("b")).orderBy("a").collect()
    assert len(sizes) > 4 and max(r.n for r in sizes) <= 100 and all(x.b < y.a for x, y in zip(sizes, sizes[1:]))
    assert got.count() == want.count() and got.exceptAll(want).count() == 0
