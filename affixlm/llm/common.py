"""Shared helpers: lineage cuts in the shared folder, size-checked broadcasts, Arrow access."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: A side is broadcast only when its counted rows times its row width stay below this many bytes.
BROADCAST_BYTES = 48 << 20


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a temporary one where it is unset and all run in one process (tests); on a cluster it must be set."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not path:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        path = tempfile.mkdtemp(prefix="affixlm-")
        spark.sparkContext.setCheckpointDir(path)
        path = spark.sparkContext.getCheckpointDir()
    return path.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Write df as a Parquet table in the shared folder and read it again: lineage ends here and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/affixlm-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def small(df: DataFrame, row_bytes: int | str, limit: int = BROADCAST_BYTES) -> DataFrame:
    """df with a broadcast hint if its measured size is within limit, else df as it is (a shuffle join follows).

    row_bytes: width of a row, or a SQL expression that gives it per row."""
    total = df.agg(F.sum(F.expr(str(row_bytes)).cast("long"))).first()[0] or 0
    return F.broadcast(df) if total <= limit else df


def number(df: DataFrame, column: str) -> Column:
    """An id column as long. Operators that order ids take whole numbers; another type is an error, not a null."""
    kind = df.schema[column].dataType
    if not isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.NullType)):
        raise TypeError(f"{column} must be a whole number, not {kind.simpleString()}")
    return F.col(column).cast("long")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
