"""Plans of the chunk store, its data source, and streams against batch."""

import uuid

import pytest
from pyspark.sql import functions as F

from chunkgrid.config import GridConfig
from chunkgrid.operators import bundles, grid, recovery
from chunkgrid.plans.grid_queries import deltas, layout
from chunkgrid.plans.stored import in_order
from chunkgrid.sources import access_log as al
from chunkgrid.sources import chunk_store, datasource
from chunkgrid.sources.tables import table
from chunkgrid.streaming import stream


def found(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.fixture(scope="module")
def stored(spark, sf, tmp_path_factory):
    v = layout(spark, sf, "user").cache()
    path = str(tmp_path_factory.mktemp("store") / "grid")
    chunk_store.write(v, path)
    return v, path


def test_store_prunes_and_pushes(spark, stored):
    v, path = stored
    for c in (0, 17, 60, 99):
        assert found(chunk_store.read(spark, path, c).select("table_id", "key", "val")) == found(recovery.grid(v, c))
    plan = chunk_store.read(spark, path, 60)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters" in plan and "died_bucket" in plan.split("PartitionFilters")[1][:400]
    assert "GreaterThan(died,60)" in plan and "LessThanOrEqual(col,60)" in plan
    assert found(chunk_store.read(spark, path).select(*v.columns)) == found(v)


def test_data_source(spark, stored):
    v, path = stored
    datasource.register(spark)
    got = spark.read.format("chunkgrid").option("path", path).option("asof", 50).load()
    assert found(got.select("table_id", "key", "val")) == found(recovery.grid(v, 50))
    some = spark.read.format("chunkgrid").option("path", path).option("between", "10,20").load()
    assert found(some) == found(v.where("(col > 10 AND col <= 20) OR (died > 10 AND died <= 20)").select("table_id", "key", "col", "died", "val"))


def test_data_source_tells_epochs_apart(spark, tmp_path):
    rows = [("a/b", e, k, c, None if c == 2 else c + 1, 100 * e + 10 * k + c) for e in (0, 1) for k in range(3) for c in range(3)]
    v = spark.createDataFrame(rows, "table_id string, epoch int, key bigint, col bigint, died bigint, val bigint")
    path = str(tmp_path / "s")
    chunk_store.write(v, path)
    datasource.register(spark)
    for e in (0, 1):
        got = spark.read.format("chunkgrid").option("path", path).option("asof", 1).option("epoch", e).load()
        assert found(got.select("table_id", "key", "val")) == sorted(("a/b", k, 100 * e + 10 * k + 1) for k in range(3))
        assert found(chunk_store.read(spark, path, 1, e).select("table_id", "key", "val")) == found(got.select("table_id", "key", "val"))
    reader = datasource.Reader({"path": path, "asof": "1"})
    assert reader._may_match({"col": 0, "died": 1}, {"col": 5, "died": 9}) and not reader._may_match({"col": 2, "died": 1}, {"col": 5, "died": 9})
    assert not reader._may_match({"col": 0, "died": 0}, {"col": 5, "died": 1})
    between = datasource.Reader({"path": path, "between": "3,5"})
    assert between._may_match({"col": 0, "died": 4}, {"col": 1, "died": 4}) and not between._may_match({"col": 0, "died": 6}, {"col": 3, "died": 9})


@pytest.mark.parametrize("mode", ["rewrite", "tombstone"])
def test_saved_layouts_recover_in_either_mode(spark, stored, tmp_path, mode):
    cfg = GridConfig(extract_mode=mode)
    chunk_store.save(stored[0], str(tmp_path / "x"), cfg)
    for c in (0, 40, 99):
        assert found(chunk_store.load(spark, str(tmp_path / "x"), c, cfg).select("table_id", "key", "val")) == found(recovery.grid(stored[0], c))


@pytest.mark.parametrize("r", [0, 200, 3000])
def test_bundle_files_hold_what_recovery_needs(spark, sf, tmp_path, r):
    d = deltas(spark, sf, "user", "user_x_k").where("col < 30").cache()
    v = grid.layout_selective(d, GridConfig(r_bp=r, stages=("exact",))).cache()
    path = str(tmp_path / "b")
    bundles.write(v, path)
    for c in (0, 7, 15, 29):
        assert found(bundles.recover(spark, path, c)) == found(recovery.incremental(d, c))
    files, manifest = spark.read.parquet(f"{path}/files"), spark.read.parquet(f"{path}/manifest")
    n = {tuple(r)[:4]: r["count"] for r in files.groupBy("table_id", "j", "side", "col").count().collect()}
    assert n == {(m.table_id, m.j, m.side, m.col): m.length for m in manifest.collect()}
    # the counter of a standing bundle is its valid members; a bundle of none isn't there
    live = {(x.table_id, x.j): x.live for x in bundles.lifecycle(bundles.participants(v)).collect()}
    held = {(x.table_id, x.j): x["count"] for x in manifest.where("side = 0 AND j >= 0 AND valid").groupBy("table_id", "j").count().collect()}
    assert held == {k: x for k, x in live.items() if x}


@pytest.mark.parametrize("kind", ["json", "orc", "csv"])
def test_manifests_go_round(spark, stored, tmp_path, kind):
    p = recovery.profile(stored[0])
    p.write.format(kind).option("header", "true").save(str(tmp_path / "x"))
    back = spark.read.format(kind).schema(p.schema).option("header", "true").load(str(tmp_path / "x"))
    assert found(back.select(*p.columns)) == found(p)


@pytest.fixture(scope="module")
def files(spark, sf, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events") / "in")
    table(spark, sf, "events").repartitionByRange(4, "event_id").sortWithinPartitions("event_id").write.parquet(path)
    return path


def test_stream_equals_batch_over_a_restart(spark, sf, files, tmp_path):
    t = stream.touches(stream.events(spark, files), al.batch_size(spark, sf))
    for _ in range(2):
        stream.grow(t, str(tmp_path / "out"), str(tmp_path / "check")).awaitTermination()
    assert found(stream.grown(spark, str(tmp_path / "out"))) == found(grid.layout_full(deltas(spark, sf, "user")))


def test_late_touches_can_go_to_the_open_interval(spark, tmp_path):
    kind = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"
    for i, ids in enumerate([[0, 15], [3, 25]]):
        spark.createDataFrame([(k, None, 1, "x", float(k), "{}") for k in ids], kind).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        t = stream.touches(stream.events(spark, str(tmp_path / "in"), 10), 1)
        stream.grow(t, str(tmp_path / "out"), str(tmp_path / "check"), late="next").awaitTermination()
    got = stream.grown(spark, str(tmp_path / "out")).orderBy("col").collect()
    assert [(r.col, r.died, r.val) for r in got] == [(0, 1, 0), (1, 2, 1500), (2, None, 2500)]


@pytest.mark.parametrize("cfg", [GridConfig(), GridConfig(r_bp=0, stages=("exact",)), GridConfig(stages=())])
def test_stream_extracts_like_the_batch(spark, sf, tmp_path, cfg):
    path = str(tmp_path / "in")
    in_order(spark, sf, path, 3)
    t = lambda: stream.touches(stream.events(spark, path), al.batch_size(spark, sf), every=100)
    want = grid.layout_selective(deltas(spark, sf, "user", every=100), cfg)
    stream.extract(t(), str(tmp_path / "out"), str(tmp_path / "check"), cfg).awaitTermination()
    assert found(stream.extracted(spark, str(tmp_path / "out"), cfg)) == found(want)
    # the last batch again, as after a failure before its commit
    for f in (tmp_path / "check" / "commits").glob("*2"):
        f.unlink()
    for f in (tmp_path / "check" / "commits").glob(".2*"):
        f.unlink()
    stream.extract(t(), str(tmp_path / "out"), str(tmp_path / "check"), cfg).awaitTermination()
    assert found(stream.extracted(spark, str(tmp_path / "out"), cfg)) == found(want)


def test_touches_meet_the_next_checkpoint(spark, files, tmp_path):
    e = stream.events(spark, files, 4)
    t = stream.touches(e, 1)
    marks = stream.events(spark, files, 4).where("event_id % 100 = 99").select(F.lit("user").alias("marker_table"), F.col("ts").alias("marker_ts"), F.expr("event_id div 100").alias("checkpoint"))
    q = stream.marked(t, marks).writeStream.format("memory").queryName("marked").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("marked").where("marker_ts < ts").isEmpty() and spark.table("marked").count() > 0


def test_state_store_emits_dead_versions(spark, sf, files, tmp_path):
    old = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        t = stream.touches(stream.events(spark, files, 4), al.batch_size(spark, sf))
        q = stream.deaths(t).writeStream.format("parquet").option("path", str(tmp_path / "dead")).option("checkpointLocation", str(tmp_path / "check")).trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", old)
    want = grid.layout_full(deltas(spark, sf, "user")).where("died IS NOT NULL").select("table_id", "key", "col", "died", "val")
    assert found(spark.read.parquet(str(tmp_path / "dead"))) == found(want)


def streamed(spark, df, tmp_path):
    name = f"w{uuid.uuid4().hex}"
    q = df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def test_windows_equal_the_batch(spark, sf, files, tmp_path):
    e = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp")).cache()
    last = e.agg(F.max("ts")).first()[0]
    closed = lambda end: F.col(end) <= F.lit(last) - F.expr("INTERVAL 1 HOUR")
    got = streamed(spark, stream.windowed_deltas(stream.events(spark, files, 4)), tmp_path)
    w = e.groupBy(F.window("ts", "12 hours").alias("w"), F.col("user_id").alias("key")).agg(F.max_by(F.round(F.col("value") * 100).cast("bigint"), "event_id").alias("val"))
    assert found(got) == found(w.where(closed("w.end")).select(F.col("w.start").alias("start"), "key", "val"))
    got = streamed(spark, stream.sliding_changes(stream.events(spark, files, 4)), tmp_path)
    w = e.groupBy(F.window("ts", "24 hours", "12 hours").alias("w")).agg(F.count("*").alias("touches"))
    assert found(got.select("start", "touches")) == found(w.where(closed("w.end")).select(F.col("w.start").alias("start"), "touches"))
    got = streamed(spark, stream.bursts(stream.events(spark, files, 4)), tmp_path)
    w = e.groupBy(F.session_window("ts", "6 hours").alias("w"), F.col("user_id").alias("key")).agg(F.count("*").alias("touches"))
    w = w.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "key", "touches")
    early = w.where(F.col("end") <= F.lit(last) - F.expr("INTERVAL 2 DAYS"))  # closed long before the stream ends
    assert set(found(early)) <= set(found(got)) <= set(found(w)) and early.count() > 100


def test_repeated_events_count_once(spark, files, tmp_path):
    twice = str(tmp_path / "twice")
    spark.read.parquet(files).coalesce(1).write.parquet(twice)
    spark.read.parquet(files).limit(300).coalesce(1).write.mode("append").parquet(twice)
    got = streamed(spark, stream.once(stream.events(spark, twice, 4)).select("event_id"), tmp_path)
    assert found(got) == found(spark.read.parquet(files).select("event_id"))


def test_touches_take_attributes(spark, sf, files, tmp_path):
    dim = table(spark, sf, "customer").select(F.col("c_custkey").alias("key"), "c_name")
    got = streamed(spark, stream.named(stream.events(spark, files, 4), dim).select("event_id", "c_name"), tmp_path)
    want = table(spark, sf, "events").join(dim, F.col("user_id") == F.col("key"), "left").select("event_id", "c_name")
    assert found(got) == found(want)


def test_scan_reads_only_what_it_needs(spark, sf):
    plan = table(spark, sf, "embeddings").where(F.col("label") == 1).select("vec_id")._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(label,1)" in plan and "embedding" not in plan.split("ReadSchema:")[1]
