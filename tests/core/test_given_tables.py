"""Queries that once made their data up read a given table, and equal their SQL on it."""

import os

import pytest
from pyspark.sql import functions as F

from affixlm.plans import queries as Q
from affixlm.plans import relational as R

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


@pytest.mark.parametrize("name", ["best_round", "cte_recursive", "join_cross_grid"])
def test_follows_the_lines(spark, tmp_path, name):
    duckdb = pytest.importorskip("duckdb")
    lines, seen = spark.read.parquet(f"{SF}/lineitem.parquet"), []
    for i, df in enumerate((lines, lines.where("l_quantity > 9 AND l_linenumber < 5 AND (l_returnflag <> 'R' OR l_quantity > 30 OR l_quantity < 20)"), lines.withColumn("l_quantity", F.when(F.col("l_linenumber") > 1, F.col("l_quantity"))))):
        df.write.parquet(f"{tmp_path}/{i}/lineitem.parquet")
        con = duckdb.connect()
        con.sql(f"CREATE VIEW lineitem AS SELECT * FROM read_parquet('{tmp_path}/{i}/lineitem.parquet/*.parquet')")
        got = {**Q.QUERIES, **R.QUERIES}[name](spark, f"{tmp_path}/{i}")
        want = con.sql({**Q.ORACLES, **R.ORACLES}[name])
        assert got.columns == want.columns
        seen.append(sorted(map(tuple, got.collect()), key=str))
        assert seen[-1] == sorted(want.fetchall(), key=str) and seen[-1]
    assert seen[0] != seen[1]
