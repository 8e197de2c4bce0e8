"""Queries that write to the cluster's shared folder first: the chunk store, its data source, and the stream."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.config import GridConfig
from chunkgrid.operators import bundles, grid, reset
from chunkgrid.plans import oracle as o
from chunkgrid.plans.grid_queries import CFG, COST, D1, D3, EXACT, LONG, TRIO, V1, deltas, last_of, layout, rec
from chunkgrid.sources import access_log as al
from chunkgrid.sources import chunk_store, datasource
from chunkgrid.sources.tables import table
from chunkgrid.streaming import stream

QUERIES: dict = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def shared(spark: SparkSession, what: str) -> str:
    """A fresh path in the shared folder; under the warehouse where none is set, as in tests."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_shared"
    return f"{base.rstrip('/')}/{what}-{uuid.uuid4().hex}"


@register("store_asof", V1 + " SELECT key, max_by(val, col) AS val FROM d WHERE col <= (SELECT max(col) // 2 FROM d) GROUP BY 1")
def _(spark, sf) -> DataFrame:
    v = layout(spark, sf, "user")
    path = shared(spark, "store")
    chunk_store.write(v, path)
    return chunk_store.read(spark, path, last_of(v) // 2).select("key", "val")


@register("store_tombstones", V1 + " SELECT key, max_by(val, col) AS val FROM d WHERE col <= (SELECT max(col) // 2 FROM d) GROUP BY 1")
def _(spark, sf) -> DataFrame:
    v = layout(spark, sf, "user")
    path = shared(spark, "tombstones")
    chunk_store.write_tombstones(v, path)
    return chunk_store.read_with_tombstones(v.drop("died"), spark.read.parquet(path), last_of(v) // 2).select("key", "val")


@register("datasource_asof", V1 + " SELECT table_id, key, col, died, val FROM v WHERE col <= (SELECT max(col) // 2 FROM d) AND (died IS NULL OR died > (SELECT max(col) // 2 FROM d))")
def _(spark, sf) -> DataFrame:
    v = layout(spark, sf, "user")
    path = shared(spark, "store")
    chunk_store.write(v, path)
    datasource.register(spark)
    return spark.read.format("chunkgrid").option("path", path).option("asof", last_of(v) // 2).load()


def _bundles(spark, sf) -> tuple[str, int]:
    v = grid.layout_selective(deltas(spark, sf, *TRIO), EXACT)
    path = shared(spark, "bundles")
    bundles.write(v, path)
    return path, last_of(v)


@register("bundle_files_asof", D3 + " SELECT table_id, key, max_by(val, col) AS val FROM d WHERE col <= (SELECT max(col) // 2 FROM d) GROUP BY ALL")
def _(spark, sf) -> DataFrame:
    path, last = _bundles(spark, sf)
    return bundles.recover(spark, path, last // 2)


@register("bundle_manifest", rec(*TRIO) + o.MEMBERS + o.LIVES + """, side0 AS (SELECT table_id, j, 0 AS side, col, "left" AS length, invalid_from IS NULL AS valid FROM ev2 WHERE gone IS NULL
  UNION ALL SELECT table_id, -1 - col, 0, col, sum(n), true FROM ch GROUP BY table_id, col HAVING count(died) = 0),
 every AS (SELECT * FROM side0 UNION ALL SELECT table_id, j, 1, col, moved, true FROM pt)
SELECT table_id, j, side, col, CAST(coalesce(sum(length) OVER (PARTITION BY table_id, j, side ORDER BY col ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS offset, CAST(length AS BIGINT) AS length, valid FROM every""")
def _(spark, sf) -> DataFrame:
    path, _ = _bundles(spark, sf)
    return spark.read.parquet(f"{path}/manifest").withColumn("side", F.col("side").cast("int"))


def _with_resets(where, cfg):
    def run(spark, sf) -> DataFrame:
        d = deltas(spark, sf, *TRIO)
        path = shared(spark, "resets")
        reset.apply(d, reset.run(d, FIXED if cfg else COST), path, cfg)
        return reset.recover(spark, path, where(last_of(d)), dedup=cfg is not None)

    return run


FIXED = GridConfig(reset="fixed", reset_every=25)
_AT = D3 + " SELECT table_id, key, max_by(val, col) AS val FROM d WHERE col <= {c} GROUP BY ALL"
for _name, _where, _c, _cfg in (
    ("first", lambda t: 0, "0", None), ("mid", lambda t: t // 2, "(SELECT max(col) // 2 FROM d)", None), ("last", lambda t: t, "(SELECT max(col) FROM d)", None),
    ("gated", lambda t: t * 2 // 3, "(SELECT max(col) * 2 // 3 FROM d)", EXACT),
):
    register(f"recover_with_resets_{_name}", _AT.format(c=_c))(_with_resets(_where, _cfg))


def in_order(spark, sf, path: str, parts: int = 4) -> None:
    """Event files whose times are in the order of the events, as a log writes them."""
    events = table(spark, sf, "events")
    n = events.count()
    for i in range(parts):
        events.where((F.col("event_id") >= i * n // parts) & (F.col("event_id") < (i + 1) * n // parts)).coalesce(1).write.mode("append").parquet(path)


@register("stream_extraction", "WITH RECURSIVE " + o.deltas("user", every=str(LONG)) + o.AXIS + o.selective(200) + " SELECT * FROM v")
def _(spark, sf) -> DataFrame:
    path = shared(spark, "stream")
    in_order(spark, sf, f"{path}/in")
    t = stream.touches(stream.events(spark, f"{path}/in"), al.batch_size(spark, sf), every=LONG)
    stream.extract(t, f"{path}/out", f"{path}/check", CFG).awaitTermination()
    return stream.extracted(spark, f"{path}/out", CFG)


@register("stream_grid", V1 + " SELECT * FROM v")
def _(spark, sf) -> DataFrame:
    path = shared(spark, "stream")
    table(spark, sf, "events").repartitionByRange(4, "event_id").write.parquet(f"{path}/in")
    t = stream.touches(stream.events(spark, f"{path}/in"), al.batch_size(spark, sf))
    stream.grow(t, f"{path}/out", f"{path}/check").awaitTermination()
    return stream.grown(spark, f"{path}/out")
