"""Where intermediate tables of these operators go."""

from __future__ import annotations

import gc
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder the cluster shares (``spark.checkpoint.dir``); one under the warehouse where none is set, as in tests."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if named:
        return named
    found = sc._jsc.sc().getCheckpointDir()
    if found.isDefined():
        return found.get()
    own = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"
    sc.setCheckpointDir(own)
    return own


def fresh_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{what}-{uuid.uuid4().hex}"


def cut(df: DataFrame, narrow: bool = False) -> DataFrame:
    """Writes df to the shared folder and goes on from there; Spark's cleaner removes it.

    It is written in a few files for each core, fewer where rows are a few numbers (narrow): every file is
    a request, and on a local disk without native code a process that the JVM starts.
    """
    shared_dir(df.sparkSession)
    return df.coalesce((4 if narrow else 16) * df.sparkSession.sparkContext.defaultParallelism).checkpoint(eager=True)


def release(spark: SparkSession) -> None:
    """Spark's cleaner removes shuffles and checkpoints of what nothing refers to any more, but only as the driver collects its garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def small(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A few rows as a local table of the JVM; no Python worker is started for them."""
    names, kinds = zip(*(c.strip().split(" ", 1) for c in schema.split(",")), strict=True)
    types = {"bigint": pa.int64(), "string": pa.string(), "double": pa.float64(), "boolean": pa.bool_()}
    columns = list(zip(*rows, strict=True)) or [[]] * len(names)
    return spark.createDataFrame(pa.table({n: pa.array(c, types[k]) for n, k, c in zip(names, kinds, columns, strict=True)}))


def spare(df: DataFrame, name: str) -> str:
    """The name, with underscores before it until no column of df has it."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = "_" + name
    return name


#: Rows of an Arrow batch: texts come to Python in batches of a few MB, which bounds a worker's memory.
BATCH_ROWS = 1000


def lean(df: DataFrame) -> DataFrame:
    """df, its session set to batches of at most BATCH_ROWS rows."""
    conf, key = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(key)) <= BATCH_ROWS:
        conf.set(key, str(BATCH_ROWS))
    return df


#: Keys that hold more than one in so many rows, and more than HOT_ROWS, are hot: there are no more of them than that.
HOT_SHARE, HOT_ROWS = 10_000, 1_000


def join_copies(rows: DataFrame, known: DataFrame, key: str, copies: str, total: int) -> DataFrame:
    """rows joined with known on the key, of which ``copies`` says how many rows have it and total how many there are.

    known has a row for each key of rows. Hot keys, at most HOT_SHARE, are broadcast, so that their rows
    stay where they are; all others meet by shuffle.
    """
    limit = max(HOT_ROWS, total // HOT_SHARE)
    flag = spare(rows, "_hot")
    hot = known.where(F.col(copies) > limit).withColumn(flag, F.lit(True))
    met = rows.join(F.broadcast(hot), key, "left")
    rest = met.where(F.col(flag).isNull()).select(*rows.columns).join(known.where(F.col(copies) <= limit), key)
    return met.where(F.col(flag)).drop(flag).unionByName(rest)


def fs_of(spark: SparkSession, path: str):
    """Hadoop's file system of a path, and the path as Hadoop's object."""
    jvm = spark._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()), p
