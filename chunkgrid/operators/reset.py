"""Baseline resets: when a checkpoint becomes a full snapshot and a new list begins, and what is stored then.

Rules run over a handful of numbers for each interval, one table after another in a task's memory.
"""

from __future__ import annotations

from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chunkgrid.config import DESER_NS, DEVICES, GridConfig
from chunkgrid.operators import grid, recovery
from chunkgrid.sources import chunk_store

DECISIONS = "table_id string, c bigint, epoch bigint, start bigint, n bigint, loaded bigint, forecast bigint, full bigint, reset boolean"


def unit_costs(cfg: GridConfig) -> tuple[int, int]:
    """Whole nanoseconds to write and to load a row."""
    write, read = DEVICES[cfg.device][:2]
    return int(cfg.row_bytes * 1000 // write), int(cfg.row_bytes * 1000 // read) + DESER_NS


def decide(c_base: float, c_incre: float, r_base: float, r_hat: float) -> bool:
    """Loading the snapshot is needed either way; strictly less wins."""
    return c_base + r_base < c_incre + r_base + r_hat


def extrapolate(log: DataFrame) -> DataFrame:
    """log (table_id, c, seconds) with the forecast for c by the two recoveries before it."""
    w = Window.partitionBy("table_id").orderBy("c")
    one, two = F.lag("seconds", 1).over(w), F.lag("seconds", 2).over(w)
    c1, c2 = F.lag("c", 1).over(w), F.lag("c", 2).over(w)
    return log.withColumn("forecast", one + (one - two) / (c1 - c2) * (F.col("c") - c1))


def touch_ages(d: DataFrame) -> DataFrame:
    """(table_id, c, prev, n): how many keys interval c touches by the interval that touched them last (-1: none).
    d: deltas, or such sums with col for c."""
    if "prev" in d.columns:
        return d.withColumnRenamed("col", "c")
    w = Window.partitionBy("table_id", "key").orderBy("col")
    return d.select("table_id", F.col("col").alias("c"), F.coalesce(F.lag("col").over(w), F.lit(-1)).alias("prev")).groupBy("table_id", "c", "prev").agg(F.count("*").alias("n"))


def _rule(cfg: GridConfig):
    """Over rows sorted by (table_id, c, prev): rows of DECISIONS. What is held is one interval's sums."""
    write, load = unit_costs(cfg)
    held = 2 if cfg.blocking == "g2c+c2s" else 1
    names = [c.split()[0] for c in DECISIONS.split(", ")]

    def run(batches):
        table, out, size = None, [], None
        c = n = fresh = epoch = start = one = two = share = full = 0

        def close():
            nonlocal epoch, start, one, two, share
            loaded, forecast = one + fresh, n if c == start else 2 * one - two
            share += n
            if cfg.reset == "cost":
                now = decide(held * write * (size or full), held * write * n, 0, load * forecast)
            elif cfg.reset == "fixed":
                now = c - start == cfg.reset_every
            elif cfg.reset == "history":
                now = (size or full) + share <= (c - start + 2) * n
            else:
                now = False
            out.append((table, c, epoch, start, n, 0 if now else loaded, forecast, size or full, now))
            if now:
                epoch, start, one, two, share = epoch + 1, c + 1, 0, 0, 0
            else:
                one, two = loaded, one

        for batch in batches:
            for t, at, prev, k, keys in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                if t != table:
                    if table is not None:
                        close()
                    table, size = t, keys
                    c = n = fresh = epoch = start = one = two = share = full = 0
                while c < at:  # intervals without a touch are checkpoints too
                    close()
                    c, n, fresh = c + 1, 0, 0
                n, full = n + k, full + (k if prev < 0 else 0)
                fresh += k if prev < start else 0
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in zip(*out, strict=True)], names)
                out = []
        if table is not None:
            close()
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in zip(*out, strict=True)], names)

    return run


def run(d: DataFrame, cfg: GridConfig, sizes: DataFrame | None = None) -> DataFrame:
    """DECISIONS for every checkpoint of each table, under cfg.reset.

    loaded: rows that recovery of c reads beyond the baseline (under thorough extraction, and under
    the differential strategy: keys touched since it). On a reset the checkpoint itself is the
    baseline and the next interval begins an epoch. The forecast continues the last two loads; an
    epoch's first checkpoint has its own increment as forecast. full: rows of a snapshot, which are the
    keys seen up to c, or those of sizes (table_id, keys) where tables are declared with all their keys.
    A table's rule is run by one task over sums by interval and last touch, which it reads in order.
    """
    ages = touch_ages(d)
    ages = ages.join(F.broadcast(sizes), "table_id", "left") if sizes is not None else ages.withColumn("keys", F.lit(None).cast("bigint"))
    dealt = ages.select("table_id", "c", "prev", "n", "keys").repartition("table_id").sortWithinPartitions("table_id", "c", "prev")
    return dealt.mapInArrow(_rule(cfg), DECISIONS)


def epochs(decisions: DataFrame) -> DataFrame:
    """(table_id, epoch, base): each epoch's baseline checkpoint, -1 for the first. A reset of the last checkpoint begins an epoch too."""
    begun = decisions.where("reset").select("table_id", (F.col("epoch") + 1).alias("epoch"), F.col("c").alias("base"))
    first = decisions.select("table_id", F.lit(0).cast("bigint").alias("epoch"), F.lit(-1).cast("bigint").alias("base")).distinct()
    return first.unionByName(begun)


def layout_with_resets(d: DataFrame, decisions: DataFrame, cfg: GridConfig | None = None) -> DataFrame:
    """Layout by epoch, thorough or under the gates of cfg; touches of an interval that became a baseline
    are in its snapshot, not in a list."""
    marks = decisions.select("table_id", F.col("c").alias("col"), "epoch", "reset")
    rows = d.join(F.broadcast(marks), ["table_id", "col"]).where("NOT reset")
    if cfg is not None:
        lists = rows.select(F.concat_ws("@", "table_id", "epoch").alias("table_id"), "key", "col", "val")
        return grid.layout_selective(lists, cfg).select(
            F.regexp_replace("table_id", "@[0-9]+$", "").alias("table_id"), F.regexp_extract("table_id", "@([0-9]+)$", 1).cast("bigint").alias("epoch"), "key", "col", "died", "val")
    w = Window.partitionBy("table_id", "epoch", "key").orderBy("col")
    return rows.select("table_id", "epoch", "key", "col", F.lead("col").over(w).alias("died"), "val")


def list_sizes(touches: DataFrame, decisions: DataFrame) -> DataFrame:
    """(table_id, epoch, col, died, n): the chunks of layout_with_resets, thorough, from sums by interval and last touch
    (table_id, col, prev, n). Both are sums or decisions for intervals, and stand on the driver."""
    lists = {(r.table_id, r.c): None if r.reset else r.epoch for r in decisions.collect()}
    rows = list_rows([(r.table_id, r.col, r.prev, r.n) for r in touches.collect()], lists)
    return touches.sparkSession.createDataFrame(rows, "table_id string, epoch bigint, col bigint, died bigint, n bigint")


def list_rows(touches: list[tuple], lists: dict) -> list[tuple]:
    """Rows of list_sizes. A version dies by its key's next touch if that is in the same list; lists: (table, interval) to
    its epoch, or None for a baseline."""
    out, left = [], {}
    for table, col, prev, n in touches:
        epoch = lists[table, col]
        if epoch is None:
            continue
        left[table, col] = left.get((table, col), 0) + n
        if prev >= 0 and lists[table, prev] == epoch:
            out.append((table, epoch, prev, col, n))
            left[table, prev] = left.get((table, prev), 0) - n
    return out + [(table, lists[table, col], col, None, n) for (table, col), n in left.items() if n]


def snapshots(d: DataFrame, decisions: DataFrame) -> DataFrame:
    """(table_id, epoch, key, val): the state at the baseline of each epoch but the first, which has none.

    A version is in the snapshots of the baselines within its life.
    """
    bases = epochs(decisions).where("base >= 0")
    met = grid.layout_full(d).join(F.broadcast(bases), "table_id").where("col <= base AND (died IS NULL OR died > base)")
    return met.select("table_id", "epoch", "key", "val")


def apply(d: DataFrame, decisions: DataFrame, path: str, cfg: GridConfig | None = None) -> None:
    """Writes what a run with resets leaves: path/snapshots by table and epoch, sorted by key, path/lists in
    the chunk store, and path/epochs."""
    decisions = decisions.cache()
    snaps = snapshots(d, decisions).repartitionByRange("table_id", "epoch", "key").sortWithinPartitions("table_id", "epoch", "key")
    snaps.write.partitionBy("table_id", "epoch").parquet(f"{path}/snapshots")
    chunk_store.write(layout_with_resets(d, decisions, cfg), f"{path}/lists")
    epochs(decisions).coalesce(1).write.parquet(f"{path}/epochs")
    decisions.unpersist()


def recover(spark: SparkSession, path: str, c: int, dedup: bool = False) -> DataFrame:
    """State (table_id, key, val) at checkpoint c of what apply has written: of each table the latest
    baseline not after c, and over it the rectangle of that epoch's list. dedup: the lists were gated."""
    bases = spark.read.parquet(f"{path}/epochs")
    at = recovery.resolve_epoch(bases, bases.select("table_id").distinct().withColumn("c", F.lit(c).cast("bigint"))).select("table_id", "epoch")
    wanted = [(r.table_id, int(r.epoch)) for r in at.collect()]  # one row a table
    pick = lambda df: reduce(DataFrame.unionByName, [df.where((F.col("table_id") == t) & (F.col("epoch") == e)) for t, e in wanted])
    rows = chunk_store.rectangle(spark, f"{path}/lists", c)
    lists = recovery.newest(pick(rows)) if dedup else pick(rows).select("table_id", "key", "val")
    base = pick(spark.read.schema("key bigint, val bigint, table_id string, epoch bigint").parquet(f"{path}/snapshots")).select("table_id", "key", F.col("val").alias("base_val"))
    both = base.join(lists, ["table_id", "key"], "full_outer")
    return both.select("table_id", "key", F.coalesce("val", "base_val").alias("val"))
