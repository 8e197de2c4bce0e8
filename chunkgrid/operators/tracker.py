"""From access logs to increments: deltas with table_id, col (interval), key and val."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def assign_interval(log: DataFrame, every: int) -> DataFrame:
    """Adds col: the interval of ``every`` iterations that the touch falls in."""
    return log.withColumn("col", F.expr(f"iteration div {int(every)}"))


def assign_calendar(log: DataFrame, ts: str, unit: str = "month") -> DataFrame:
    """Adds col: whole calendar units since the epoch."""
    if unit == "month":
        return log.withColumn("col", ((F.year(ts) - 1970) * 12 + F.month(ts) - 1).cast("bigint"))
    return log.withColumn("col", F.date_diff(F.to_date(ts), F.lit("1970-01-01").cast("date")).cast("bigint"))


def deltas(log: DataFrame, how: str = "last") -> DataFrame:
    """The keys that each interval touches, with the last value, or the sum of values.

    One shuffle by (table_id, col, key) with partial aggregation before it.
    """
    value = F.max_by("val", "ord") if how == "last" else F.sum("val")
    return log.groupBy("table_id", "col", "key").agg(value.alias("val"))


def interval_sizes(d: DataFrame) -> DataFrame:
    return d.groupBy("table_id", "col").agg(F.count("*").alias("n"))


def update_fraction(d: DataFrame, sizes: DataFrame) -> DataFrame:
    """Share of each table's keys that an interval touches. sizes: table_id, keys."""
    n = interval_sizes(d).join(F.broadcast(sizes), "table_id")
    return n.select("table_id", "col", "n", "keys", F.round(F.col("n") / F.col("keys"), 6).alias("fraction"))


def table_keys(d: DataFrame) -> DataFrame:
    return d.groupBy("table_id").agg(F.count_distinct("key").alias("keys"))
