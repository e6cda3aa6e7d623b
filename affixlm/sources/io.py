"""Tables with fixed schemas, versioned model folders, and the marked-text format (x#, stem, +x) for hand-split corpora."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from affixlm.operators import gold as G

# Schemas of the tables that the methods read.
SCHEMAS = {
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "conversations": "conv_id long, turn long, role string, text string",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
}


class SchemaDrift(ValueError):
    pass


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table, checked against its schema by name and type."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if name in SCHEMAS:
        want = [(c.split(" ")[0], c.split(" ")[1].replace("long", "bigint")) for c in SCHEMAS[name].split(", ")]
        if missing := [c for c in want if c not in df.dtypes]:
            raise SchemaDrift(f"{name}: {missing}")
        return df.select(*[c for c, _ in want])
    return df


def read_text(spark: SparkSession, path: str, kind: str, schema: str | None = None) -> DataFrame:
    """Raw text from parquet, orc, csv, json or plain lines, with an explicit schema where the format needs one."""
    reader = spark.read.schema(schema) if schema and kind != "text" else spark.read
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)


def write_model(state, path: str, version: int) -> None:
    """Counts, weights, compositions and stems of a state, partitioned by language; the manifest comes last, so a version without one is not read."""
    base = f"{path}/version={version}"
    for name, df in (("c3", state.c3), ("weights", state.weights), ("comps", state.comps), ("stems", state.stems)):
        df.write.mode("overwrite").partitionBy("lang").parquet(f"{base}/{name}")
    state.c3.sparkSession.createDataFrame([(version,)], "version int").write.mode("overwrite").json(f"{base}/manifest")


def read_model(spark: SparkSession, path: str, version: int):
    from affixlm.operators.bootstrap import State

    base = f"{path}/version={version}"
    if spark.read.schema("version int").json(f"{base}/manifest").first()["version"] != version:
        raise ValueError("the manifest is of another version")
    return State(*(spark.read.parquet(f"{base}/{n}") for n in ("c3", "weights", "comps", "stems")))


def write_marked_text(splits: DataFrame, path: str) -> None:
    """One line per sentence: language, sentence key, marked morphemes."""
    lines = splits.groupBy("lang", "h", "sent_no").agg(F.array_sort(F.collect_list(F.struct("tok_no", G.render().alias("s")))).alias("t"))
    lines.select(F.concat_ws("\t", "lang", "h", F.col("sent_no").cast("string"), F.array_join(F.transform("t", lambda x: x.s), "  ")).alias("value")).write.mode("overwrite").text(path)


def read_marked_text(spark: SparkSession, path: str) -> DataFrame:
    """Gold tokens from such lines; tokens are two spaces apart, morphemes one."""
    f = F.split("value", "\t")
    rows = spark.read.text(path).select(f[0].alias("lang"), f[1].alias("h"), f[2].cast("int").alias("sent_no"), F.posexplode(F.split(f[3], "  ")).alias("tok_no", "split"))
    m = F.split("split", " ")
    part = lambda keep, strip: F.transform(F.filter(m, keep), strip)
    return rows.select("lang", "h", "sent_no", "tok_no", F.regexp_replace("split", r"[#+ ]", "").alias("word"),
                       part(lambda x: x.endswith("#"), lambda x: F.substring(x, F.lit(1), F.length(x) - 1)).alias("prefixes"),
                       F.element_at(F.filter(m, lambda x: ~x.endswith("#") & ~x.startswith("+")), 1).alias("stem"),
                       part(lambda x: x.startswith("+"), lambda x: F.substring(x, F.lit(2), F.length(x))).alias("suffixes"))


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a temporary folder where it is unset and all run in one process. On a cluster it must be set."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not path:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="affixlm-core-"))
        path = spark.sparkContext.getCheckpointDir()
    return path.rstrip("/")


def stored(df: DataFrame, rows: int = 0) -> DataFrame:
    """df as a Parquet table in the shared folder, read again: it is computed once, holds no executor memory, survives lost executors, and its size is known to the planner. rows: of a file at most; 0 is no limit."""
    path = f"{shared_folder(df.sparkSession)}/affixlm-core-{uuid.uuid4().hex}"
    df.write.option("maxRecordsPerFile", rows).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def _files(spark: SparkSession, path: str) -> tuple:
    """(name, bytes, time) of the files of a path, or () if there is none; by Hadoop's file systems, so that any store will do."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(spark._jsc.hadoopConfiguration())
    if not fs.exists(at):
        return ()
    if fs.getFileStatus(at).isFile():
        found = [fs.getFileStatus(at)]
    else:
        found = list(fs.listStatus(at))
    return tuple(sorted((f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in found))


_SHARED: dict[tuple, tuple[object, list[str]]] = {}


def at_hand(spark: SparkSession, inputs: list[str], name: str):
    """What `once` has made under this name and still holds, or None."""
    key = (spark.sparkContext.applicationId, name, *((i, _files(spark, i)) for i in inputs))
    return _SHARED[key][0] if key in _SHARED and all(_files(spark, path) for path in _SHARED[key][1]) else None


def once(spark: SparkSession, inputs: list[str], name: str, make: Callable[[], object], tables: Callable[[object], list[DataFrame]] = lambda made: []):
    """What make returns, made once for a session and the present state of the input files. It is made again when an input changes, or when a table that it rests on is gone."""
    if (found := at_hand(spark, inputs, name)) is not None:
        return found
    key = (spark.sparkContext.applicationId, name, *((i, _files(spark, i)) for i in inputs))
    made = make()
    _SHARED[key] = made, [f for df in tables(made) for f in df.inputFiles()[:1]]
    return made
