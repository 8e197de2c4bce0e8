"""The strategies the grid is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgrid.operators import recovery


def full(base: DataFrame, d: DataFrame, c: int) -> DataFrame:
    """The whole table at checkpoint c. base: table_id, key, base_val."""
    return recovery.overlay(base, recovery.incremental(d, c))


def incremental(d: DataFrame) -> DataFrame:
    """What it stores: the increments."""
    return d


def differential(d: DataFrame, c: int) -> DataFrame:
    """What checkpoint c stores: the latest value of each key touched since the baseline."""
    return recovery.incremental(d, c)


def merged_up_to(c, max_runs: int):
    """The last interval that is in the merged run after interval c; -1 if there is none.

    Older runs are merged whenever run number max_runs arrives, so every max_runs - 2 intervals from the first time on.
    """
    first, step = max_runs - 1, max(1, max_runs - 2)
    return F.when(c < first, F.lit(-1).cast("bigint")).otherwise(first - 1 + F.floor((c - first) / step).cast("bigint") * step)


def merge_tree_runs(d: DataFrame, c: int, max_runs: int = 3) -> DataFrame:
    """The rows of the runs that exist after interval c: (table_id, run, key, val, col). Run 0 is the merged one,
    in which each key stands once; fresh runs are as they came."""
    merged = merged_up_to(F.lit(c).cast("bigint"), max_runs)
    run = F.when(F.col("col") <= merged, F.lit(0).cast("bigint")).otherwise(F.col("col") - merged)
    rows = d.where(F.col("col") <= c).withColumn("run", run)
    return rows.groupBy("table_id", "run", "key").agg(F.max_by("val", "col").alias("val"), F.max("col").alias("col"))


def merge_tree(d: DataFrame, max_runs: int = 3) -> DataFrame:
    """(table_id, c, runs, rows, dups, rewritten, oldest): the store after each interval.

    rows: rows that a recovery of c reads; dups: those of keys that stand in several runs, dropped only
    then; rewritten: rows that compaction has read and written at c; oldest: the smallest checkpoint
    that can still be recovered, since merging loses those within the merged run.
    """
    if max_runs < 3:
        raise ValueError("a merge tree needs room for the merged run, a fresh one and the one that arrives")
    seen = recovery.differential_profile(d).withColumnRenamed("rows", "keys")
    both = seen.join(recovery.incremental_profile(d).withColumnRenamed("rows", "total"), ["table_id", "c"])
    c = F.col("c")
    x = both.withColumns({"merged": merged_up_to(c, max_runs), "last": F.when(c > 0, merged_up_to(c - 1, max_runs)).otherwise(-1)})
    at = lambda name: both.select("table_id", F.col("c").alias(name), F.col("keys").alias(f"{name}_keys"), F.col("total").alias(f"{name}_total"))
    x = x.join(at("merged"), ["table_id", "merged"], "left").join(at("last"), ["table_id", "last"], "left").na.fill(0, ["merged_keys", "merged_total", "last_keys", "last_total"])
    rows = F.col("merged_keys") + F.col("total") - F.col("merged_total")
    came = F.col("last_keys") + F.col("merged_total") - F.col("last_total")
    return x.select(
        "table_id", "c", (c - F.col("merged") + (F.col("merged") >= 0).cast("bigint")).alias("runs"), rows.alias("rows"), (rows - F.col("keys")).alias("dups"),
        F.when(F.col("merged") > F.col("last"), came + F.col("merged_keys")).otherwise(0).alias("rewritten"), F.greatest("merged", F.lit(0)).alias("oldest"),
    )


def merge_tree_state(runs: DataFrame) -> DataFrame:
    """The newest checkpoint out of the runs."""
    return recovery.newest(runs)
