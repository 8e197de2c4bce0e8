"""A directory of versions, laid out so that recovery reads little.

Rows are partitioned by table, epoch and a bucket of ``died``; live versions have a far sentinel
there, so that one conjunct ``died > c`` prunes by partition and by row-group statistics. Within a
file rows are sorted by key, and Parquet Bloom filters on the key serve point lookups.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.config import GridConfig

LIVE = (1 << 62) - 1
#: Deaths of so many intervals share a directory.
DIED_SPAN = 16
#: Directory of versions that live.
LIVE_BUCKET = 1 << 40


def write(versions: DataFrame, path: str, rows_a_file: int = 4_000_000, mode: str = "append") -> None:
    """versions: table_id, epoch (0 if missing), key, col, died, and values. One task for each directory and key range."""
    if "epoch" not in versions.columns:
        versions = versions.withColumn("epoch", F.lit(0))
    stored = versions.withColumn("died", F.coalesce("died", F.lit(LIVE))).withColumn("died_bucket", F.when(F.col("died") == LIVE, F.lit(LIVE_BUCKET)).otherwise(F.expr(f"died div {DIED_SPAN}")))
    dealt = stored.repartitionByRange("table_id", "epoch", "died_bucket", "key").sortWithinPartitions("table_id", "epoch", "died_bucket", "col", "key")
    out = dealt.write.partitionBy("table_id", "epoch", "died_bucket").mode(mode).option("maxRecordsPerFile", rows_a_file)
    out.option("parquet.bloom.filter.enabled#key", "true").parquet(path)


def rectangle(spark: SparkSession, path: str, c: int) -> DataFrame:
    """The stored rows of all epochs that recovery of checkpoint c loads, with table_id and epoch."""
    rows = spark.read.parquet(path)
    return rows.where((F.col("col") <= c) & (F.col("died") > c) & (F.col("died_bucket") >= c // DIED_SPAN))


def read(spark: SparkSession, path: str, c: int | None = None, epoch: int = 0) -> DataFrame:
    """All stored versions of an epoch, or those that recovery of checkpoint c loads."""
    every = spark.read.parquet(path)
    rows = (every if c is None else rectangle(spark, path, c)).where(F.col("epoch") == epoch)
    live = F.when(F.col("died") != LIVE, F.col("died")).alias("died")
    return rows.select("table_id", *[live if n == "died" else F.col(n) for n in every.columns if n not in ("table_id", "epoch", "died_bucket")])


def save(layout: DataFrame, path: str, cfg: GridConfig) -> None:
    """The layout as cfg.extract_mode has it: chunks by their deaths, or increments with tombstones beside them."""
    if cfg.extract_mode == "rewrite":
        write(layout, f"{path}/chunks")
    else:
        layout.drop("died").repartitionByRange("table_id", "col", "key").sortWithinPartitions("table_id", "col", "key").write.partitionBy("table_id").parquet(f"{path}/increments")
        write_tombstones(layout, f"{path}/tombstones")


def load(spark: SparkSession, path: str, c: int, cfg: GridConfig) -> DataFrame:
    """What recovery of c loads of a saved layout."""
    if cfg.extract_mode == "rewrite":
        return read(spark, f"{path}/chunks", c)
    return read_with_tombstones(spark.read.parquet(f"{path}/increments"), spark.read.parquet(f"{path}/tombstones"), c)


def write_tombstones(layout: DataFrame, path: str) -> None:
    """The narrow table (table_id, key, col, died) of the mode that never rewrites vectors."""
    layout.where("died IS NOT NULL").select("table_id", "key", "col", "died").write.mode("append").parquet(path)


def read_with_tombstones(rows: DataFrame, tombstones: DataFrame, c: int) -> DataFrame:
    """Rows (table_id, key, col, ...) of increments that are valid at c, given which versions have died."""
    dead = tombstones.where(F.col("died") <= c).select("table_id", "key", "col")
    return rows.where(F.col("col") <= c).join(dead, ["table_id", "key", "col"], "left_anti")
