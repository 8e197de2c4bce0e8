"""Recovery of any checkpoint, and what it loads."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def rectangle_rows(layout: DataFrame, c: int) -> DataFrame:
    """The stored rows that recovery of checkpoint c loads."""
    return layout.where((F.col("col") <= c) & (F.col("died").isNull() | (F.col("died") > c)))


def grid(layout: DataFrame, c: int, dedup: bool = False) -> DataFrame:
    """State (table_id, key, val) at checkpoint c. Layouts with gates hold stale rows and need dedup: the highest column wins."""
    rows = rectangle_rows(layout, c)
    if dedup:
        return newest(rows)
    return rows.select("table_id", "key", "val")


def newest(rows: DataFrame) -> DataFrame:
    """Of each key the value of the highest column."""
    return rows.groupBy("table_id", "key").agg(F.max_by("val", "col").alias("val"))


def rectangle(cells: DataFrame, c: int) -> DataFrame:
    """The cells of checkpoint c: columns up to c, rows above T - c."""
    t = Window.partitionBy("table_id")
    return cells.withColumn("t", F.max("col").over(t) + 1).where((F.col("col") <= c) & (F.col("row") <= F.col("t") - c - 1)).drop("t")


def axis(d: DataFrame) -> DataFrame:
    """(table_id, c) for all checkpoints of each table."""
    return d.groupBy("table_id").agg((F.max("col")).alias("last")).select("table_id", F.explode(F.expr("sequence(0L, last)")).alias("c"))


def prefix(steps: DataFrame, marks: DataFrame, name: str) -> DataFrame:
    """Running sums of (table_id, c, step) at every checkpoint of marks (table_id, c)."""
    sums = steps.groupBy("table_id", "c").agg(F.sum("step").alias("step"))
    w = Window.partitionBy("table_id").orderBy("c")
    both = marks.join(sums, ["table_id", "c"], "left")
    return both.select("table_id", "c", F.sum(F.coalesce("step", F.lit(0))).over(w).alias(name))


def profile(layout: DataFrame) -> DataFrame:
    """(table_id, c, rows): rows that recovery of each checkpoint loads, by +1 at birth and -1 at death. layout: rows, or chunks.sizes."""
    n = F.col("n") if "n" in layout.columns else F.lit(1)
    ends = F.array(F.struct(F.col("col").alias("c"), n.alias("step")), F.struct(F.col("died").alias("c"), (-n).alias("step")))
    steps = layout.select("table_id", F.explode(ends).alias("x")).where("x.c IS NOT NULL").select("table_id", "x.c", "x.step")
    return prefix(steps, axis(layout), "rows")


def incremental_profile(d: DataFrame) -> DataFrame:
    """d: deltas, or their sums by interval and last touch (table_id, col, prev, n)."""
    n = F.sum("n") if "prev" in d.columns else F.count("*")
    return prefix(d.groupBy("table_id", F.col("col").alias("c")).agg(n.alias("step")), axis(d), "rows")


def differential_profile(d: DataFrame) -> DataFrame:
    """Keys touched since the baseline, by first touches. d: as in incremental_profile."""
    if "prev" in d.columns:
        return prefix(d.where("prev < 0").select("table_id", F.col("col").alias("c"), F.col("n").alias("step")), axis(d), "rows")
    first = d.groupBy("table_id", "key").agg(F.min("col").alias("c"))
    return prefix(first.groupBy("table_id", "c").agg(F.count("*").alias("step")), axis(d), "rows")


def incremental(d: DataFrame, c: int) -> DataFrame:
    """State at c from increments: all are loaded, the newest of a key wins."""
    return d.where(F.col("col") <= c).groupBy("table_id", "key").agg(F.max_by("val", "col").alias("val"))


def diff(layout: DataFrame, c1: int, c2: int) -> DataFrame:
    """Keys whose value differs between checkpoints c1 < c2, with both values (null: not there)."""
    changed = layout.where(((F.col("col") > c1) & (F.col("col") <= c2)) | ((F.col("died") > c1) & (F.col("died") <= c2)))
    old = grid(changed, c1, dedup=True).withColumnRenamed("val", "old_val")
    new = grid(changed, c2, dedup=True).withColumnRenamed("val", "new_val")
    return old.join(new, ["table_id", "key"], "full_outer").where("NOT old_val <=> new_val")


def history(layout: DataFrame, key: int) -> DataFrame:
    return layout.where(F.col("key") == key).select("table_id", "key", "col", "died", "val")


def lookup(layout: DataFrame, key: int, c: int) -> DataFrame:
    """One key at one checkpoint, the newest chunk first."""
    return rectangle_rows(layout, c).where(F.col("key") == key).groupBy("table_id", "key").agg(F.max_by("val", "col").alias("val"), F.max("col").alias("col"))


def overlay(base: DataFrame, state: DataFrame) -> DataFrame:
    """base (table_id, key, base_val) with the recovered values put over it."""
    return base.join(state, ["table_id", "key"], "left").select("table_id", "key", F.coalesce("val", "base_val").alias("val"))


def resolve_epoch(epochs: DataFrame, targets: DataFrame) -> DataFrame:
    """For targets (table_id, c): the epoch whose baseline is the latest not after c, and c relative to it.

    epochs: table_id, epoch, base (the checkpoint that is its baseline, -1 for the first).
    """
    met = targets.join(F.broadcast(epochs), "table_id").where("base <= c")
    best = met.groupBy("table_id", "c").agg(F.max("base").alias("base"), F.max_by("epoch", "base").alias("epoch"))
    return best.select("table_id", "c", "epoch", "base", (F.col("c") - F.col("base") - 1).alias("relative"))
