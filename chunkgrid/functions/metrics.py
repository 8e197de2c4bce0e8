"""Cost and accuracy measures. Counters are integers; modelled seconds are rounded and kept apart from wall clock."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chunkgrid.config import BLOCK_BYTES, DEDUP_NS, DESER_NS, DEVICES, GridConfig
from chunkgrid.operators import bundles, chunks, recovery


def device_profile(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(k, *v) for k, v in DEVICES.items()], "device string, seq_wr double, seq_rd double, rand_wr double, rand_rd double")


def on_devices(df: DataFrame) -> DataFrame:
    """Each row of df once for each device, with its bandwidths."""
    names = ["device", "seq_wr", "seq_rd", "rand_wr", "rand_rd"]
    devices = F.array(*[F.struct(*[F.lit(v).alias(n) for n, v in zip(names, (k, *values), strict=True)]) for k, values in DEVICES.items()])
    return df.withColumn("on", F.explode(devices)).select(*df.columns, *[f"on.{n}" for n in names])


def loads(d: DataFrame, layout: DataFrame, bundle: bool = True) -> DataFrame:
    """(strategy, table_id, c, rows, files, dups): what each strategy loads to recover c, the grid from bundles or from plain files."""
    distinct = recovery.differential_profile(d).withColumnRenamed("rows", "keys")
    files = bundles.files_accessed(layout).select("table_id", "c", F.col("bundled" if bundle else "plain").alias("files"))
    inc = recovery.incremental_profile(d).select(F.lit("incremental").alias("strategy"), "table_id", "c", "rows", (F.col("c") + 1).alias("files"))
    dif = recovery.differential_profile(d).select(F.lit("differential").alias("strategy"), "table_id", "c", "rows", F.lit(1).cast("bigint").alias("files"))
    grid = recovery.profile(layout).join(files, ["table_id", "c"]).select(F.lit("grid").alias("strategy"), "table_id", "c", "rows", "files")
    every = inc.unionByName(dif).unionByName(grid).join(distinct, ["table_id", "c"])
    return every.select("strategy", "table_id", "c", "rows", "files", (F.col("rows") - F.col("keys")).alias("dups"))


def _seconds(c, name: str):
    return F.round(c, 9).alias(name)


def recovery_model(counters: DataFrame, row_bytes: int) -> DataFrame:
    """Modelled seconds of each recovery on each device: sequential bytes, random blocks, deserialization, dropping duplicates."""
    x = on_devices(counters)
    io = F.col("rows") * row_bytes / (F.col("seq_rd") * 1e6) + F.col("files") * BLOCK_BYTES / (F.col("rand_rd") * 1e6)
    cpu = (F.col("rows") * DESER_NS + F.col("dups") * DEDUP_NS) / 1e9
    return x.select("device", "strategy", "table_id", "c", _seconds(io, "io_s"), _seconds(cpu, "cpu_s"), _seconds(io + cpu, "total_s"))


def writes(d: DataFrame, log: DataFrame) -> DataFrame:
    """(strategy, table_id, c, g2c_rows, c2s_rows): rows copied off the device, and rows moved to and from storage."""
    n = d.groupBy("table_id", F.col("col").alias("c")).agg((F.sum("n") if "prev" in d.columns else F.count("*")).alias("n"))
    dif = recovery.differential_profile(d)
    moved = log.select("table_id", F.col("j").alias("c"), (F.col("loaded_rows") + F.col("rewritten_rows")).alias("more"))
    g = n.join(moved, ["table_id", "c"], "left")
    out = n.select(F.lit("incremental").alias("strategy"), "table_id", "c", F.col("n").alias("g2c_rows"), F.col("n").alias("c2s_rows"))
    out = out.unionByName(dif.select(F.lit("differential").alias("strategy"), "table_id", "c", F.col("rows").alias("g2c_rows"), F.col("rows").alias("c2s_rows")))
    return out.unionByName(g.select(F.lit("grid").alias("strategy"), "table_id", "c", F.col("n").alias("g2c_rows"), (F.col("n") + F.coalesce("more", F.lit(0))).alias("c2s_rows")))


def construction_model(w: DataFrame, row_bytes: int) -> DataFrame:
    x = on_devices(w)
    s = lambda c: F.col(c) * row_bytes / (F.col("seq_wr") * 1e6)
    return x.select("device", "strategy", "table_id", "c", _seconds(s("g2c_rows"), "g2c_s"), _seconds(s("c2s_rows"), "c2s_s"))


def reset_loads(decisions: DataFrame, name: str = "differential_reset") -> DataFrame:
    """As loads: the differential strategy under reset decisions."""
    return decisions.select(F.lit(name).alias("strategy"), "table_id", "c", F.col("loaded").alias("rows"), F.lit(1).cast("bigint").alias("files"), F.lit(0).cast("bigint").alias("dups"))


def reset_writes(decisions: DataFrame, name: str = "differential_reset") -> DataFrame:
    """As writes: the differential strategy under reset decisions."""
    rows = F.when(F.col("reset"), F.col("full")).otherwise(F.col("loaded"))
    return decisions.select(F.lit(name).alias("strategy"), "table_id", "c", rows.alias("g2c_rows"), rows.alias("c2s_rows"))


def mean_recovery(counters: DataFrame, row_bytes: int, against: str = "grid") -> DataFrame:
    """(device, table_id, strategy, rows, mean_s, ratio): the mean of modelled recovery times over all checkpoints,
    and over that of ``against``. The model is linear, so the mean is the model of the sums."""
    s = counters.groupBy("table_id", "strategy").agg(*[F.sum(c).alias(c) for c in ("rows", "files", "dups")], F.count("*").alias("n"))
    io = F.col("rows") * row_bytes / (F.col("seq_rd") * 1e6) + F.col("files") * BLOCK_BYTES / (F.col("rand_rd") * 1e6)
    cpu = (F.col("rows") * DESER_NS + F.col("dups") * DEDUP_NS) / 1e9
    x = on_devices(s).withColumn("s", (io + cpu) / F.col("n"))
    base = x.where(F.col("strategy") == against).select("device", "table_id", F.col("s").alias("base"))
    return x.join(base, ["device", "table_id"]).select("device", "table_id", "strategy", "rows", F.round("s", 9).alias("mean_s"), F.round(F.col("s") / F.col("base"), 6).alias("ratio"))


def mean_construction(w: DataFrame, row_bytes: int) -> DataFrame:
    """(device, table_id, strategy, g2c_rows, c2s_rows, g2c_s, c2s_s): rows of all checkpoints, and mean modelled times."""
    s = w.groupBy("table_id", "strategy").agg(F.sum("g2c_rows").alias("g2c_rows"), F.sum("c2s_rows").alias("c2s_rows"), F.count("*").alias("n"))
    mean = lambda c: F.round(F.col(c) * row_bytes / (F.col("seq_wr") * 1e6) / F.col("n"), 9)
    return on_devices(s).select("device", "table_id", "strategy", "g2c_rows", "c2s_rows", mean("g2c_rows").alias("g2c_s"), mean("c2s_rows").alias("c2s_s"))


MANIFEST_BYTES = 48


def filter_bytes(cfg: GridConfig) -> int:
    return (cfg.bloom_bits + 7) // 8


def stored(layout: DataFrame, cfg: GridConfig) -> DataFrame:
    """(table_id, rows, dead_rows, chunks, live, bytes) that a layout takes after its last interval: every version
    once, what stands invalid in bundles, a manifest row for each chunk and a filter for each live one."""
    n = chunks.sizes(layout)
    s = n.groupBy("table_id").agg(F.sum("n").alias("rows"), F.count("*").alias("chunks"), F.count_if(F.col("died").isNull()).alias("live"))
    dead = bundles.dead_steps(bundles.participants(layout)).groupBy("table_id").agg(F.sum("step").alias("dead_rows"))
    s = s.join(dead, "table_id", "left").na.fill(0, ["dead_rows"])
    size = (F.col("rows") + F.col("dead_rows")) * cfg.row_bytes + F.col("chunks") * MANIFEST_BYTES + F.col("live") * filter_bytes(cfg)
    return s.select("table_id", "rows", "dead_rows", "chunks", "live", size.alias("bytes"))


def grid_storage(layout: DataFrame, cfg: GridConfig) -> DataFrame:
    """(table_id, c, rows, dead, chunks, live) that the grid takes after each checkpoint."""
    axis = recovery.axis(layout)
    n = layout.groupBy("table_id", "col", "died").agg(F.count("*").alias("n"))
    step = lambda df, at, k: df.select("table_id", F.col(at).alias("c"), k.alias("step"))
    one = F.lit(1)
    ends = n.groupBy("table_id", "col").agg(F.max("died").alias("last"), F.count_if(F.col("died").isNull()).alias("open")).where("open = 0")
    live = step(n.select("table_id", "col").distinct(), "col", one).unionByName(step(ends, "last", -one))
    deep = step(n.where("died IS NOT NULL"), "died", one)
    born = step(n.groupBy("table_id", "col").agg(F.sum("n").alias("n")), "col", F.col("n"))
    out = recovery.prefix(born, axis, "rows")
    for name, steps in (("dead", bundles.dead_steps(bundles.participants(layout))), ("deep", deep), ("live", live)):
        out = out.join(recovery.prefix(steps, axis, name), ["table_id", "c"])
    return out.select("table_id", "c", "rows", "dead", (F.col("deep") + F.col("live")).alias("chunks"), "live")


def storage_curve(d: DataFrame, layout: DataFrame, cfg: GridConfig) -> DataFrame:
    """(strategy, table_id, c, bytes) stored after each checkpoint, with the table's first snapshot. full stores
    the table each time; the grid has its versions, what stands invalid in bundles, and its metadata."""
    keys = d.groupBy("table_id").agg(F.count_distinct("key").alias("keys"))
    inc = recovery.incremental_profile(d).withColumnRenamed("rows", "inc")
    w = Window.partitionBy("table_id").orderBy("c")
    dif = recovery.differential_profile(d).withColumn("dif", F.sum("rows").over(w)).drop("rows")
    x = inc.join(dif, ["table_id", "c"]).join(keys, "table_id").join(grid_storage(layout, cfg), ["table_id", "c"])
    meta = F.col("chunks") * MANIFEST_BYTES + F.col("live") * filter_bytes(cfg)
    zero = F.lit(0)
    kinds = [("full", F.col("keys") * (F.col("c") + 1), zero), ("incremental", F.col("inc"), zero), ("differential", F.col("dif"), zero), ("grid", F.col("rows") + F.col("dead"), meta)]
    rows = F.array(*[F.struct(F.lit(k).alias("strategy"), ((F.col("keys") + v) * cfg.row_bytes + m).cast("bigint").alias("bytes")) for k, v, m in kinds])
    return x.select("table_id", "c", F.explode(rows).alias("x")).select("x.strategy", "table_id", "c", "x.bytes")


def metadata_bytes(meta: DataFrame, cfg: GridConfig) -> DataFrame:
    """(table_id, chunks, meta_bytes, data_bytes, share_bp): manifest rows, and a filter for each live chunk."""
    live = F.count_if(F.col("died").isNull())
    m = meta.groupBy("table_id").agg(F.count("*").alias("chunks"), (F.count("*") * MANIFEST_BYTES + live * filter_bytes(cfg)).alias("meta_bytes"), (F.sum("n") * cfg.row_bytes).alias("data_bytes"))
    return m.withColumn("share_bp", F.expr("meta_bytes * 10000 div data_bytes"))


def state_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(only_a, only_b): rows of one state that the other lacks; both 0 if recovery is exact."""
    zero = F.lit(0).cast("bigint")
    both = a.withColumn("more", F.lit(1)).unionByName(b.withColumn("more", F.lit(-1)))
    both = both.groupBy(*a.columns).agg(F.sum("more").alias("more"))
    only = lambda n: F.coalesce(F.sum(F.greatest(zero, n)), zero)
    return both.agg(only(F.col("more")).alias("only_a"), only(-F.col("more")).alias("only_b"))


def forecast_error(profile: DataFrame) -> DataFrame:
    """(table_id, c, rows, forecast, error): how far two loads continued in a line miss the next."""
    w = Window.partitionBy("table_id").orderBy("c")
    f = profile.withColumn("forecast", 2 * F.lag("rows", 1).over(w) - F.lag("rows", 2).over(w))
    return f.where("forecast IS NOT NULL").withColumn("error", F.round(F.abs(F.col("forecast") - F.col("rows")) / F.col("rows"), 6))


def backlog(work: DataFrame, interval: int) -> DataFrame:
    """work (table_id, j, cost) with lag: how far extraction is behind when its interval ends, in units of cost.

    lag_j = max(0, lag_{j-1} + cost_j - interval), as a running sum less its running minimum.
    """
    w = Window.partitionBy("table_id").orderBy("j")
    s = work.withColumn("s", F.sum(F.col("cost") - interval).over(w))
    return s.select("table_id", "j", "cost", (F.col("s") - F.least(F.lit(0), F.min("s").over(w))).alias("lag"))


def end_to_end(decisions: DataFrame, write_ns: int, load_ns: int) -> DataFrame:
    """(table_id, c, nanoseconds): all constructions up to c and one recovery of it, under the reset decisions."""
    win = Window.partitionBy("table_id").orderBy("c")
    built = F.sum(F.when(F.col("reset"), F.col("full")).otherwise(F.col("n")) * write_ns).over(win)
    return decisions.select("table_id", "c", (built + (F.col("full") + F.col("loaded")) * load_ns).alias("nanoseconds"))


def recovery_wall(df: DataFrame) -> float:
    """Seconds of wall clock to load everything, without a sink."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
