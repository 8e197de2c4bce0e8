"""The grid: every version of a key lives in [col, died), and recovery is a point-in-time read.

A version is pulled out of row 0 by the interval that next touches its key. Its row is
``T - died``, or 0 while it lives; rows are computed, so pushing them down costs nothing.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chunkgrid.config import BLOOM_A, BLOOM_B, GridConfig
from chunkgrid.operators import decisions, filters

VERSIONS = ["table_id", "key", "col", "died", "val"]


def layout_full(d: DataFrame) -> DataFrame:
    """Thorough extraction of all intervals at once: one window, one shuffle by (table_id, key)."""
    later = Window.partitionBy("table_id", "key").orderBy("col")
    return d.select("table_id", "key", "col", F.lead("col").over(later).alias("died"), "val")


def row_of(t: Column, died: Column) -> Column:
    return F.when(died.isNull(), F.lit(0).cast("bigint")).otherwise(t - died)


def insert(state: DataFrame, chunk: DataFrame, j: int) -> DataFrame:
    """State after interval j: live versions of the chunk's keys are pulled out, the chunk joins row 0."""
    keys = chunk.select("table_id", "key", F.lit(True).alias("hit"))
    moved = state.join(keys, ["table_id", "key"], "left")
    died = F.when(F.col("died").isNull() & F.col("hit"), F.lit(j).cast("bigint")).otherwise(F.col("died"))
    fresh = chunk.select("table_id", "key", F.lit(j).cast("bigint").alias("col"), F.lit(None).cast("bigint").alias("died"), "val")
    return moved.withColumn("died", died).select(*VERSIONS).unionByName(fresh)


def replay(d: DataFrame, lineage_every: int = 8) -> DataFrame:
    """Inserts all intervals one after another; equals layout_full. Lineage is cut in the shared folder."""
    cols = sorted(r.col for r in d.select("col").distinct().collect())
    d = d.repartition("table_id", "key").cache()
    last = len(cols) - 1
    state = d.limit(0).select("table_id", "key", "col", F.lit(None).cast("bigint").alias("died"), "val")
    for i, j in enumerate(cols):
        state = insert(state, d.where(F.col("col") == j), j)
        if i % lineage_every == lineage_every - 1 or i == last:
            state = _cut(state)
    d.unpersist()
    return state


def _cut(df: DataFrame, most: int = 8) -> DataFrame:
    """Checkpoints into the cluster's shared folder, in up to so many parts; one beside the warehouse where none is set, as in tests."""
    sc = df.sparkSession.sparkContext
    if not sc.getConf().get("spark.checkpoint.dir") and not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(df.sparkSession.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints")
    return df.coalesce(max(1, min(most, sc.defaultParallelism))).checkpoint(eager=True)


def intervals(d: DataFrame) -> DataFrame:
    """(table_id, t): number of intervals so far."""
    return d.groupBy("table_id").agg((F.max("col") + 1).alias("t"))


def cells(layout: DataFrame) -> DataFrame:
    """All T(T+1)/2 cells of each table, with their sizes; empty placeholders have 0."""
    t = intervals(layout)
    grid = t.select("table_id", "t", F.explode(F.expr("sequence(0L, t - 1)")).alias("col"))
    grid = grid.select("*", F.explode(F.expr("sequence(0L, t - 1 - col)")).alias("row"))
    grid = grid.withColumn("died", F.when(F.col("row") > 0, F.col("t") - F.col("row")))
    n = layout.groupBy("table_id", "col", F.coalesce("died", F.lit(-1)).alias("d")).agg(F.count("*").alias("n"))
    out = grid.withColumn("d", F.coalesce("died", F.lit(-1))).join(n, ["table_id", "col", "d"], "left")
    return out.select("table_id", "row", "col", "died", F.coalesce("n", F.lit(0)).alias("n"))


# ---- selective extraction ------------------------------------------------------------------------

LOG = decisions.LOG


def replay_shard(key: np.ndarray, col: np.ndarray, cfg: GridConfig) -> tuple[np.ndarray, list[tuple]]:
    """died of each row (-1: live) and counters by interval, for one shard held in memory."""
    order = np.lexsort((key, col))
    k, c = key[order], col[order]
    died = np.full(len(k), -1, np.int64)
    t = int(c.max()) + 1 if len(c) else 0
    starts = np.searchsorted(c, np.arange(t + 1))
    a, b, m = np.array(BLOOM_A)[: cfg.bloom_hashes], np.array(BLOOM_B)[: cfg.bloom_hashes], cfg.bloom_bits
    filters_: dict[int, np.ndarray] = {}  # kept until an extraction changes the chunk
    hashes = lambda x: (a[:, None] * (x % 1000003) + b[:, None]) % 2147483647 % m
    live = [np.arange(starts[i], starts[i + 1]) for i in range(t)]
    log = []
    for j in range(1, t):
        new = k[starts[j] : starts[j + 1]]
        probes = hashes(new) if "bloom" in cfg.stages else None
        n = [0] * 8
        for i in range(j):
            mine = live[i]
            if not len(mine) or not len(new):
                continue
            n[0] += 1
            if "range" in cfg.stages and (k[mine[-1]] < new[0] or new[-1] < k[mine[0]]):
                continue
            n[1] += 1
            base = len(new) if cfg.ratio_base == "new" else len(mine)
            if "bloom" in cfg.stages:
                if i not in filters_:
                    bits = np.zeros(m, bool)
                    bits[hashes(k[mine]).ravel()] = True
                    filters_[i] = np.packbits(bits)
                held = filters_[i][probes >> 3] >> (7 - (probes & 7)).astype(np.uint8) & 1
                if int(held.all(0).sum()) * 10000 <= cfg.bloom_bp * base:
                    continue
            n[2] += 1
            n[4] += len(mine)
            hit = np.isin(k[mine], new, assume_unique=True)
            dup = int(hit.sum())
            # without the exact gate whatever was loaded is extracted, if there is anything
            if dup * 10000 <= (cfg.exact_bp * base if "exact" in cfg.stages else 0):
                n[5] += 1
                continue
            n[3] += 1
            n[6] += len(mine)
            n[7] += dup
            died[mine[hit]] = j
            live[i] = mine[~hit]
            filters_.pop(i, None)
        log.append((j, *n))
    out = np.empty(len(k), np.int64)
    out[order] = died
    return out, log


#: Rows of a shard that one task replays in memory; of larger ones all pairs of chunks are weighed at once (decisions).
REPLAY_ROWS = 1_000_000


def _shard(cfg: GridConfig) -> Column:
    return F.pmod(F.xxhash64("key"), F.lit(cfg.shards))


def _fits(d: DataFrame, cfg: GridConfig, rows: int) -> bool:
    largest = d.groupBy("table_id", _shard(cfg).alias("shard")).count().agg(F.max("count")).first()[0] or 0
    return largest <= rows


def _split(d: DataFrame, cfg: GridConfig) -> DataFrame:
    return d.withColumn("table_id", F.concat_ws("/", "table_id", _shard(cfg))) if cfg.shards > 1 else d


def _whole(df: DataFrame, cfg: GridConfig) -> DataFrame:
    return df.withColumn("table_id", F.regexp_replace("table_id", "/[0-9]+$", "")) if cfg.shards > 1 else df


def layout_selective(d: DataFrame, cfg: GridConfig, replay_rows: int = REPLAY_ROWS) -> DataFrame:
    """Layout under the gates of cfg. Shards that fit a task are replayed there; if one does not, all go by decisions.layout.

    With shards > 1 each part of a table, by hash of the key, decides by its own ratios.
    """
    if not _fits(d, cfg, replay_rows):
        return _whole(decisions.layout(_split(d, cfg), cfg), cfg).select(*VERSIONS)

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        died, _ = replay_shard(pdf["key"].to_numpy(), pdf["col"].to_numpy(), cfg)
        return pdf[["table_id", "key", "col", "val"]].assign(died=pd.array(np.where(died < 0, None, died), "Int64"))

    out = d.withColumn("shard", _shard(cfg)).groupBy("table_id", "shard").applyInPandas(run, "table_id string, key bigint, col bigint, val bigint, died bigint")
    return out.select(*VERSIONS)


def extraction_log(d: DataFrame, cfg: GridConfig, replay_rows: int = REPLAY_ROWS) -> DataFrame:
    """Counters of each insert: pairs considered, passed by each gate, rows loaded, useless loads, rows rewritten and moved."""
    names = [c.split()[0] for c in LOG.split(", ")]
    if not _fits(d, cfg, replay_rows):
        counted = set(cfg.stages) <= {"exact"}  # what the other gates let pass is counted by waves
        log = _whole(decisions.decided(_split(d, cfg), cfg).log() if counted else waves(_split(d, cfg), cfg)[1], cfg)
    else:

        def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
            _, log = replay_shard(pdf["key"].to_numpy(), pdf["col"].to_numpy(), cfg)
            return pd.DataFrame([(key[0], *r) for r in log], columns=names)

        log = d.withColumn("shard", _shard(cfg)).groupBy("table_id", "shard").applyInPandas(run, LOG)
    return log.groupBy("table_id", "j").agg(*[F.sum(c).alias(c) for c in names[2:]]) if cfg.shards > 1 else log


def wave(state: DataFrame, chunk: DataFrame, j: int, cfg: GridConfig) -> tuple[DataFrame, list[tuple]]:
    """State after interval j under the gates, and a row of LOG for each table of the chunk.

    What crosses to the driver is one row of counts for each pair of a table's new chunk with a live one;
    keys never do. Filters are built for the chunks that the range gate has left, and packed.
    """
    spark, live = state.sparkSession, state.where("died IS NULL")
    sizes = live.select("table_id", "col", "key").unionByName(chunk.select("table_id", F.lit(-1).cast("bigint").alias("col"), "key"))
    sizes = sizes.groupBy("table_id", "col").agg(F.count("*").alias("n"), F.min("key").alias("lo"), F.max("key").alias("hi")).collect()
    new = {r.table_id: r for r in sizes if r.col < 0}
    tables = sorted(new)
    found = [r for r in sizes if r.col >= 0 and r.table_id in new]
    every = [(r.table_id, r.col, r.n, new[r.table_id].n) for r in found]
    near = "range" not in cfg.stages
    ranged = [p for p, r in zip(every, found, strict=True) if near or (r.lo <= new[r.table_id].hi and new[r.table_id].lo <= r.hi)]
    kind, passed = "table_id string, col bigint, n bigint, n_new bigint", ranged
    if "bloom" in cfg.stages and ranged:
        passed = [tuple(r) for r in filters.bloom_gate(live, chunk, spark.createDataFrame(ranged, kind), cfg).select("table_id", "col", "n", "n_new").collect()]
    loaded = filters.duplicates(live, chunk, F.broadcast(spark.createDataFrame(passed, kind))).withColumn("ok", filters.worth(cfg)).collect() if passed else []
    log = []
    for t in tables:
        own = [r for r in loaded if r.table_id == t]
        won = [r for r in own if r.ok]
        count = lambda rows, t=t: sum(r[0] == t for r in rows)
        log.append((t, j, count(every), count(ranged), count(passed), len(won), sum(r.n for r in own), len(own) - len(won), sum(r.n for r in won), sum(r.dup for r in won)))
    picks = spark.createDataFrame([(r.table_id, r.col) for r in loaded if r.ok], "table_id string, col bigint").withColumn("picked", F.lit(True))
    hit = chunk.select("table_id", "key", F.lit(True).alias("hit"))
    moved = state.join(F.broadcast(picks), ["table_id", "col"], "left").join(hit, ["table_id", "key"], "left")
    died = F.when(F.col("died").isNull() & F.col("hit") & F.col("picked"), F.lit(j).cast("bigint")).otherwise(F.col("died"))
    fresh = chunk.select("table_id", "key", F.lit(j).cast("bigint").alias("col"), F.lit(None).cast("bigint").alias("died"), "val")
    return moved.withColumn("died", died).select(*VERSIONS).unionByName(fresh), log


def waves(d: DataFrame, cfg: GridConfig) -> tuple[DataFrame, DataFrame]:
    """The layout and the extraction log of tables of any size: one wave of joins for each interval.

    Live rows and chunk are partitioned alike, so the gates' joins on the key don't shuffle the state again.
    """
    spark = d.sparkSession
    d = d.repartition("table_id", "key").cache()
    cols = sorted(r.col for r in d.select("col").distinct().collect())
    state, log = d.select("table_id", "key", "col", F.lit(None).cast("bigint").alias("died"), "val").where("false"), []
    for i, j in enumerate(cols):
        state, rows = wave(state, d.where(F.col("col") == j).select("table_id", "key", "val"), j, cfg)
        log += [r for r in rows if j > 0]
        if i % cfg.lineage_every == cfg.lineage_every - 1:
            state = _cut(state)
    state = _cut(state)
    d.unpersist()
    return state, spark.createDataFrame(log, LOG)


def layout_waves(d: DataFrame, cfg: GridConfig) -> DataFrame:
    """As layout_selective with one shard, for tables of any size."""
    return waves(d, cfg)[0]
