"""Chunks: the rows of one interval, sorted by key, and their metadata."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def build(d: DataFrame) -> DataFrame:
    """Rows laid out as sorted chunks; a hot chunk is spread over partitions by key ranges."""
    return d.repartitionByRange("table_id", "col", "key").sortWithinPartitions("table_id", "col", "key")


def sizes(layout: DataFrame) -> DataFrame:
    """(table_id, col, died, n) of the chunks of a layout; such sizes stay as they are."""
    return layout if "n" in layout.columns else layout.groupBy("table_id", "col", "died").agg(F.count("*").alias("n"))


def metadata(versions: DataFrame) -> DataFrame:
    """(table_id, col, died, n, min_key, max_key) of every chunk; deltas have only live chunks."""
    if "died" not in versions.columns:
        versions = versions.withColumn("died", F.lit(None).cast("bigint"))
    return versions.groupBy("table_id", "col", "died").agg(F.count("*").alias("n"), F.min("key").alias("min_key"), F.max("key").alias("max_key"))
