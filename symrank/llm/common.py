"""Shared pieces of the text operators: table access, durable intermediates, connected components."""

from __future__ import annotations

import ctypes
import os
import re
import tempfile
import uuid
import weakref

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; one of our own only where that setting is unset and everything runs in one process."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = os.path.join(tempfile.gettempdir(), "checkpoints")
    return f"{found.rstrip('/')}/symrank"


#: Lets Spark remove the files of a query's shuffles when the query ends.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_written: "weakref.WeakKeyDictionary[DataFrame, str]" = weakref.WeakKeyDictionary()


def durable(spark: SparkSession, df: DataFrame, what: str) -> DataFrame:
    """df, written to the shared folder and read back: cuts lineage, survives lost executors. Its shuffles' files go then."""
    path = f"{shared_dir(spark)}/{re.sub(r'[^a-z0-9_]', '', what)}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    _written[out] = path
    return out


def discard(*frames: DataFrame) -> None:
    """Deletes what durable wrote for these frames, once nothing that isn't written itself depends on them."""
    for df in frames:
        if path := _written.pop(df, None):
            jvm, spark = df.sparkSession._jvm, df.sparkSession
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def tidy() -> None:
    """Gives memory that a worker no longer uses back to the system: the worker may live on beside others."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not every C library has it
        pass


def slices(batch, col: int, most: int):
    """Parts of an Arrow batch whose texts in column `col` take `most` bytes together, or one row if that takes more."""
    sizes = pc.fill_null(pc.binary_length(batch.column(col)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends, at = np.cumsum(sizes), 0
    while at < len(batch):
        end = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, "right")))
        yield batch.slice(at, end - at)
        at = end


def ascii_lower(col) -> "F.Column":
    """Lower-cases A-Z only. Pure ASCII text takes the fast built-in; null stays null."""
    return F.when(F.length(col) == F.octet_length(col), F.lower(col)).otherwise(F.translate(col, UPPER, LOWER))


def components(spark: SparkSession, edges: DataFrame, a: str, b: str) -> DataFrame:
    """Connected components of the links (a, b), longs: returns (node, component), component = smallest node.

    Alternates two star contractions: every node hooks its larger neighbours, then its smaller ones, to the
    smallest neighbour it knows. Each round is a fixed number of shuffles over at most the first edge count;
    the rounds needed grow with the logarithm of the component size. Nodes without links are not returned.
    """
    edges = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u <> v")
    edges = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    edges = durable(spark, edges, "edges")
    state = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u <> v").distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        old, edges = edges, durable(spark, small.where("u <> v").distinct(), "edges")
        discard(old)
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
