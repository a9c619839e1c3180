"""Reading and writing: columnar and text files, catalog tables, bucketed lexicons, and scratch tables that cut lineage."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_own: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """parquet, orc, csv, json, text (lines, or wholetext=True), or table (path is its name)."""
    if fmt == "table":
        return spark.table(path)
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write(df: DataFrame, path: str, fmt: str = "parquet", by: str | None = None, mode: str = "overwrite", **options) -> None:
    """Any file format partitioned by a column, or noop to run a plan without keeping rows."""
    writer = df.write.format(fmt).mode(mode).options(**options)
    if fmt == "noop":
        writer.save()
    else:
        (writer.partitionBy(by) if by else writer).save(path)


def save_bucketed(df: DataFrame, name: str, key: str = "word", buckets: int = 64) -> None:
    """A catalog table whose joins on the key need no shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)


def merged(df: DataFrame) -> DataFrame:
    """df for a join by sorting. Spark takes a table's files or its shuffled blocks for its size; of text that repeats itself they are so small that tables of any size
    would be broadcast through the driver."""
    return df.hint("merge")


#: Rows of a table that is broadcast in a join; a longer one is sorted.
BROADCAST_ROWS = 50_000


def broadcast_if_small(df: DataFrame, size: Column | None = None) -> DataFrame:
    """A table for a join whose rows (or what size counts in each) are counted, not guessed; longer ones are merged. The count computes df: hand over what is kept."""
    n = df.agg(F.count("*") if size is None else F.sum(size)).first()[0] or 0
    return F.broadcast(df) if n <= BROADCAST_ROWS else merged(df)


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder; one of our own only where the session names none and one machine does all."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if not re.match(r"local(\[|$)", master):
        raise ValueError(f"set spark.checkpoint.dir to a folder that all executors of {master} share: intermediate tables are written there")
    if not _own:
        _own.append("file://" + tempfile.mkdtemp(prefix="segmdl_"))
    return _own[0]


def keep(df: DataFrame, name: str) -> DataFrame:
    """df as a written table in the shared folder: iterations start from files that outlive executors."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._segmdl_path = path
    return out


def forget(*frames: DataFrame | None) -> None:
    """Delete tables that keep() wrote and nobody reads again."""
    for df in frames:
        path = getattr(df, "_segmdl_path", None)
        if path:
            p = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(p, True)
