"""The grid fed by a stream of touches.

Three ways: ``grow`` appends increments batch by batch, for a layout that is computed when it is read;
``extract`` inserts intervals as they close, with the gates, one after another; and ``deaths`` keeps each
key's last version in Spark's state store and emits versions as they die.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from chunkgrid.config import GridConfig
from chunkgrid.operators import grid
from chunkgrid.sources.tables import SCHEMAS

EVENTS = SCHEMAS["events"]
DEAD = "table_id string, key bigint, col bigint, died bigint, val bigint"


def events(spark: SparkSession, path: str, files_a_batch: int = 1) -> DataFrame:
    """Event files of a folder as a stream; ts becomes a timestamp, since watermarks need one."""
    found = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_a_batch).parquet(path)
    return found.withColumn("ts", F.col("ts").cast("timestamp"))


def touches(stream: DataFrame, batch: int, every: int = 10) -> DataFrame:
    """(table_id, key, col, val, ord, ts) of the feature ``user``."""
    return stream.select(F.lit("user").alias("table_id"), F.col("user_id").alias("key"), F.expr(f"event_id div {batch * every}").alias("col"), F.round(F.col("value") * 100).cast("bigint").alias("val"), F.col("event_id").alias("ord"), "ts")


def windowed_deltas(stream: DataFrame, width: str = "12 hours", late: str = "1 hour") -> DataFrame:
    """Increments as tumbling windows; touches later than the watermark are dropped."""
    w = stream.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), F.col("user_id").alias("key"))
    return w.agg(F.max_by(F.round(F.col("value") * 100).cast("bigint"), "event_id").alias("val")).select(F.col("w.start").alias("start"), "key", "val")


def sliding_changes(stream: DataFrame, width: str = "24 hours", slide: str = "12 hours", late: str = "1 hour") -> DataFrame:
    """Keys that changed within overlapping windows."""
    w = stream.withWatermark("ts", late).groupBy(F.window("ts", width, slide).alias("w"))
    return w.agg(F.approx_count_distinct("user_id").alias("keys"), F.count("*").alias("touches")).select(F.col("w.start").alias("start"), "keys", "touches")


def bursts(stream: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    """Bursts of touches of each key, closed by a gap."""
    w = stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), F.col("user_id").alias("key"))
    return w.agg(F.count("*").alias("touches")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "key", "touches")


def once(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event once, for sources that may repeat them."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def named(stream: DataFrame, dim: DataFrame) -> DataFrame:
    """Touches with attributes of a static table (key, ...)."""
    return stream.join(dim, stream.user_id == dim.key, "left")


def marked(t: DataFrame, markers: DataFrame, late: str = "1 hour", span: str = "12 hours") -> DataFrame:
    """Touches joined with their table's checkpoint markers (marker_table, marker_ts, checkpoint) that follow within a span; both are streams."""
    left, right = t.withWatermark("ts", late), markers.withWatermark("marker_ts", late)
    return left.join(right, F.expr(f"table_id = marker_table AND marker_ts >= ts AND marker_ts < ts + INTERVAL {span}"))


class LastVersion(StatefulProcessor):
    """Keeps a key's live version; a touch of a later interval emits it with its death."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.live = handle.getValueState("live", "col bigint, val bigint, ord bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        table, k = key
        pdf = pd.concat(list(rows)).sort_values("ord")
        now = self.live.get() if self.live.exists() else None
        out = []
        for col, val, ord_ in zip(pdf["col"], pdf["val"], pdf["ord"], strict=True):
            if now is not None and col > now[0]:
                out.append((table, k, now[0], int(col), now[1]))
            if now is None or ord_ > now[2]:
                now = (int(col), int(val), int(ord_))
        self.live.update(now)
        yield pd.DataFrame(out, columns=["table_id", "key", "col", "died", "val"])

    def close(self) -> None:
        pass


def deaths(t: DataFrame) -> DataFrame:
    """Dead versions (DEAD) as their keys are touched again; needs the RocksDB state store."""
    return t.drop("ts").groupBy("table_id", "key").transformWithStateInPandas(LastVersion(), outputStructType=DEAD, outputMode="append", timeMode="none")


def _exists(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def _newest(spark: SparkSession, path: str, batch_id: int):
    """The newest interval of all batches up to one, as that one noted it; None before the first."""
    mark = f"{path}/_newest-{batch_id}"
    return spark.read.schema("newest bigint").parquet(mark).first()[0] if batch_id >= 0 and _exists(spark, mark) else None


TOUCH = "table_id string, col bigint, key bigint, val bigint, ord bigint"
STATE = "table_id string, key bigint, col bigint, died bigint, val bigint"


def extract(t: DataFrame, path: str, checkpoint: str, cfg: GridConfig, last: bool = False, available_now: bool = True):
    """Starts a query that inserts intervals of touches into the grid as they close, under the gates of cfg.

    An interval closes when a later one is seen; touches of the open one wait in path/open-<batch>. Each
    batch reads what the batch before it left, inserts the closed intervals one after another (an
    extraction waits for the one before it, while training writes on) and writes path/state-<batch>, so a
    batch that is run again gives the same. Touches of intervals that are closed by then go to the open one.
    ``last``: the stream has ended, so its last interval is closed with the batch that holds it.
    """

    def put(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        of = lambda what, schema: spark.read.schema(schema).parquet(f"{path}/{what}-{batch_id - 1}") if _exists(spark, f"{path}/{what}-{batch_id - 1}") else spark.createDataFrame([], schema)
        state, waiting = of("state", STATE), of("open", TOUCH)
        opened = waiting.agg(F.max("col")).first()[0]
        new = batch.select("table_id", F.greatest("col", F.lit(opened).cast("bigint")).alias("col"), "key", "val", "ord")
        both = waiting.unionByName(new).groupBy("table_id", "col", "key").agg(F.max_by("val", "ord").alias("val"), F.max("ord").alias("ord"))
        both = both.repartition("table_id", "key").cache()
        cols = sorted(r.col for r in both.select("col").distinct().collect())
        keep = cols[-1:] if not last else []
        for i, j in enumerate(cols[: len(cols) - len(keep)]):
            state, _ = grid.wave(state, both.where(F.col("col") == j).select("table_id", "key", "val"), j, cfg)
            if i % cfg.lineage_every == cfg.lineage_every - 1:
                state = grid._cut(state)
        state.write.mode("overwrite").parquet(f"{path}/state-{batch_id}")
        both.where(F.col("col").isin(keep) if keep else F.lit(False)).write.mode("overwrite").parquet(f"{path}/open-{batch_id}")
        both.unpersist()

    writer = t.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def extracted(spark: SparkSession, path: str, cfg: GridConfig) -> DataFrame:
    """The layout that extract has left, after its open interval is closed; nothing is written."""
    p = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/state-*")
    found = p.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(p)
    newest = max(int(f.getPath().getName().split("-")[1]) for f in found)
    state, waiting = spark.read.schema(STATE).parquet(f"{path}/state-{newest}"), spark.read.schema(TOUCH).parquet(f"{path}/open-{newest}")
    for r in waiting.select("col").distinct().collect():  # one interval at most
        state, _ = grid.wave(state, waiting.select("table_id", "key", "val"), r.col, cfg)
    return state


def grow(t: DataFrame, path: str, checkpoint: str, available_now: bool = True, late: str = "own"):
    """Starts a query that appends each batch's versions of touches under path/batch=<id>.

    A batch that is run again overwrites its own folder, so restarts leave the same grid. Extraction
    is by reading: ``grown`` folds the batches of an interval and pulls versions out. late: touches of
    intervals before the newest of earlier batches stay in their ``own``, or go to that one (``next``).
    """

    def put(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        before = _newest(spark, path, batch_id - 1)
        if late == "next":
            batch = batch.withColumn("col", F.greatest("col", F.lit(before).cast("bigint")))
        d = batch.groupBy("table_id", "col", "key").agg(F.max_by("val", "ord").alias("val"), F.max("ord").alias("ord"))
        d.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")
        now = spark.read.parquet(f"{path}/batch={batch_id}").agg(F.greatest(F.max("col"), F.lit(before).cast("bigint")).alias("newest"))
        now.write.mode("overwrite").parquet(f"{path}/_newest-{batch_id}")

    writer = t.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def grown(spark: SparkSession, path: str) -> DataFrame:
    """The thorough layout of all batches under path."""
    d = spark.read.parquet(path).groupBy("table_id", "col", "key").agg(F.max_by("val", "ord").alias("val"))
    later = Window.partitionBy("table_id", "key").orderBy("col")
    return d.select("table_id", "key", "col", F.lead("col").over(later).alias("died"), "val")
