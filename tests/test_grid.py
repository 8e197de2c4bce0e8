"""The toy grid, the invariants of the layout, and the anchor counters."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from chunkgrid.config import DEVICES, GridConfig
from chunkgrid.functions import metrics
from chunkgrid.operators import bundles, chunks, filters, grid, recovery, reset, strategies, tracker
from chunkgrid.plans.grid_queries import deltas, summary

TOY = {0: [1, 2, 3], 1: [3, 4, 5], 2: [1, 4, 6], 3: [5, 6, 7]}


def make(spark, by, table="t"):
    rows = [(table, c, k, 100 * c + k) for c, keys in by.items() for k in keys]
    return spark.createDataFrame(rows, "table_id string, col bigint, key bigint, val bigint")


def found(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.fixture(scope="module")
def toy(spark):
    return make(spark, TOY).cache()


def test_toy_cells(toy):
    got = {(r.row, r.col): r.n for r in grid.cells(grid.layout_full(toy)).collect()}
    want = {(0, 0): 1, (0, 1): 1, (0, 2): 2, (0, 3): 3, (1, 0): 0, (1, 1): 1, (1, 2): 1, (2, 0): 1, (2, 1): 1, (3, 0): 1}
    assert got == want


def test_toy_recovery_and_bundles(toy):
    v = grid.layout_full(toy)
    assert recovery.rectangle_rows(v, 1).count() == 5
    assert {r.key: r.val for r in recovery.grid(v, 1).collect()} == {1: 1, 2: 2, 3: 103, 4: 104, 5: 105}
    p = bundles.participants(v)
    members = {}
    for r in bundles.members(p).collect():
        members.setdefault(r.j, set()).add(r.col)
    assert members == {1: {0}, 2: {0, 1}, 3: {1, 2}}
    life = {r.j: (r.members, r.live, r.removed_at) for r in bundles.lifecycle(p).collect()}
    assert life == {1: (1, 0, 2), 2: (2, 1, None), 3: (2, 2, None)}


@pytest.mark.parametrize("r, thorough", [(3300, True), (3400, False)])
def test_toy_thresholds_are_strict(toy, r, thorough):
    v = grid.layout_selective(toy, GridConfig(r_bp=r))
    assert (found(v) == found(grid.layout_full(toy))) == thorough
    if not thorough:
        assert v.where("died IS NOT NULL").isEmpty()
        assert recovery.rectangle_rows(v, 3).count() == 12
        assert recovery.grid(v, 3, dedup=True).count() == 7


@pytest.mark.parametrize("stages", [(), ("range",), ("exact",), ("range", "exact"), ("range", "bloom", "exact")])
def test_waves_equal_replay(toy, stages):
    cfg = GridConfig(r_bp=3000, stages=stages)
    assert found(grid.layout_waves(toy, cfg)) == found(grid.layout_selective(toy, cfg).select(*grid.VERSIONS))


def test_large_shards_go_by_waves(toy):
    cfg = GridConfig(r_bp=3000, shards=2)
    assert found(grid.layout_selective(toy, cfg, replay_rows=3)) == found(grid.layout_selective(toy, cfg).select(*grid.VERSIONS))


def test_insert_equals_window(toy):
    assert found(grid.replay(toy)) == found(grid.layout_full(toy))


@pytest.mark.parametrize("by", [{0: [1]}, {0: [1], 3: [1]}, {0: [1, 2], 1: [3, 4]}, {c: [7] for c in range(5)}])
def test_degenerate_logs(spark, by):
    d = make(spark, by)
    v = grid.layout_full(d)
    assert found(grid.layout_selective(d, GridConfig(r_bp=0)).select(*grid.VERSIONS)) == found(v)
    for c in range(max(by) + 1):
        assert found(recovery.grid(v, c)) == found(recovery.incremental(d, c).select("table_id", "key", "val"))
        assert recovery.rectangle_rows(v, c).count() == len({k for i, keys in by.items() if i <= c for k in keys})


@pytest.mark.parametrize("feature", ["user", "user_x_k", "valbucket"])
def test_invariants(spark, sf01, feature):
    d = deltas(spark, sf01, feature).cache()
    v, t = grid.layout_full(d), d.agg(F.max("col")).first()[0] + 1
    assert v.count() == d.count()
    assert found(recovery.profile(v)) == found(recovery.differential_profile(d))
    s = grid.layout_selective(d, GridConfig()).cache()
    alone = grid.layout_selective(d, GridConfig(stages=("exact",)))
    assert metrics.state_diff(s, alone).first()[:] == (0, 0)
    for c in (0, t // 2, t - 1):
        truth = recovery.incremental(d, c)
        assert metrics.state_diff(recovery.grid(v, c), truth).first()[:] == (0, 0)
        assert metrics.state_diff(recovery.grid(s, c, dedup=True), truth).first()[:] == (0, 0)
    f = bundles.files_accessed(v).collect()
    assert all(r.nominal_plain == (r.c + 1) + (t - r.c - 1) * (r.c + 1) and r.bundled <= r.nominal_bundled for r in f)
    # the plain count peaks in the middle
    deep = {r.c: r.nominal_plain - r.c - 1 for r in f}
    assert max(deep, key=deep.get) in (t // 2 - 1, t // 2)


ANCHORS = {
    ("user_x_k", (), 0): (1435, 188586, 260224, 30586, 2171), ("user_x_k", ("range", "bloom"), 200): (197, 29927, 303474, 5559, 2551), ("user_x_k", ("range", "bloom", "exact"), 200): (153, 23368, 306180, 4849, 2465),
    ("user_x_k", ("range", "bloom", "exact"), 400): (2, 318, 320791, 2054, 2054), ("user", (), 0): (297, 9198, 9372, 931, 324), ("user", ("range", "bloom", "exact"), 200): (252, 9141, 10120, 1496, 994),
    ("drift", ("range", "bloom", "exact"), 200): (31, 1496, 51125, 1842, 1842),
}


@pytest.mark.parametrize("feature, stages, r", list(ANCHORS))
def test_anchor_counters(spark, sf01, feature, stages, r):
    got = summary("x", grid.layout_selective(deltas(spark, sf01, feature), GridConfig(r_bp=r, stages=stages))).first()
    assert (got.extractions, got.rewritten, got.recovery_rows, got.plain_files, got.bundled_files) == ANCHORS[feature, stages, r]


def test_gate_counters(spark, sf01):
    log = lambda *stages: grid.extraction_log(deltas(spark, sf01, "user_x_k"), GridConfig(stages=stages)).agg(F.sum("pairs"), F.sum("bloom_passed"), F.sum("loaded_rows")).first()
    assert log("range", "bloom", "exact")[1:] == (203, 31056)
    assert log("range", "bloom")[1:] == (197, 29927)
    assert log("exact")[:] == (1953, 1953, 296875)


def test_trends_with_r(spark, sf01):
    d = deltas(spark, sf01, "user_x_k").cache()
    got = [summary("x", grid.layout_selective(d, GridConfig(r_bp=r))).first() for r in (0, 100, 200, 400)]
    assert [g.recovery_rows for g in got] == sorted(g.recovery_rows for g in got)
    assert [g.rewritten for g in got] == sorted((g.rewritten for g in got), reverse=True)
    assert [g.plain_files for g in got] == sorted((g.plain_files for g in got), reverse=True)


def test_shards_add_up(spark, sf01):
    d = deltas(spark, sf01, "user")
    v = grid.layout_selective(d, GridConfig(r_bp=0, shards=4)).select(*grid.VERSIONS)
    assert metrics.state_diff(v, grid.layout_full(d)).first()[:] == (0, 0)


@pytest.mark.parametrize("most", [3, 4, 5, 7])
def test_merge_tree_keeps_only_the_newest(spark, most):
    d = spark.createDataFrame([("x", c, k, 100 * c + k) for c in range(12) for k in {c % 5, c % 3, 7, 20 + c}], "table_id string, col bigint, key bigint, val bigint")
    rows = {r.c: r for r in strategies.merge_tree(d, most).collect()}
    merged, fresh = -1, []
    for c in range(12):
        fresh.append(c)
        if len(fresh) + (merged >= 0) >= most:
            merged, fresh = c - 1, [c]
        runs = strategies.merge_tree_runs(d, c, most)
        held = runs.groupBy("run").count().collect()
        assert len(held) == rows[c].runs == len(fresh) + (merged >= 0) and rows[c].oldest == max(merged, 0)
        n, keys = runs.count(), runs.select("key").distinct().count()
        assert (rows[c].rows, rows[c].dups) == (n, n - keys) and (rows[c].rewritten > 0) == (merged == c - 1 and c > 0)
        if c in (5, 11):
            assert found(strategies.merge_tree_state(runs)) == found(recovery.incremental(d, c))
    with pytest.raises(ValueError):
        strategies.merge_tree(d, 2)


def test_resets(spark, sf01):
    d = deltas(spark, sf01, "user", "user_x_k")
    for rule in ("none", "fixed", "cost", "history"):
        r = reset.run(d, GridConfig(reset=rule)).cache()
        assert r.count() == 126
        assert rule != "none" or r.where("reset").isEmpty()
        e = reset.epochs(r)
        got = recovery.resolve_epoch(e, r.select("table_id", "c"))
        assert got.where("relative < -1 OR base > c").isEmpty()
    assert reset.decide(3, 1, 5, 2.5) and not reset.decide(3, 1, 5, 2)


def test_cost_model_orders_strategies(spark, sf01):
    d = deltas(spark, sf01, "user").cache()
    m = metrics.recovery_model(metrics.loads(d, grid.layout_full(d)), 264).groupBy("device", "strategy").agg(F.avg("total_s").alias("s")).collect()
    s = {(r.device, r.strategy): r.s for r in m}
    for device in DEVICES:
        assert s[device, "grid"] < s[device, "incremental"]
        assert s[device, "differential"] <= s[device, "grid"]


def test_bloom_has_no_false_negatives():
    from chunkgrid.functions.udfs import pack, probe

    rng = np.random.default_rng(1)
    keys = rng.integers(0, 1 << 40, 5000)
    assert probe(pack(keys), keys).all()
    assert probe(pack(keys), rng.integers(1 << 41, 1 << 42, 20000)).mean() < 0.05
    assert filters.bloom_size(0, 0.01) == 64


def test_backlog(spark):
    w = spark.createDataFrame([("t", j, c) for j, c in enumerate([1, 9, 9, 0, 0, 9])], "table_id string, j bigint, cost bigint")
    lag, want = 0, []
    for c in [1, 9, 9, 0, 0, 9]:
        lag = max(0, lag + c - 5)
        want.append(lag)
    assert [r.lag for r in metrics.backlog(w, 5).orderBy("j").collect()] == want


def test_diff_history_lookup(toy):
    v = grid.layout_full(toy)
    assert {r.key: (r.old_val, r.new_val) for r in recovery.diff(v, 0, 2).collect()} == {1: (1, 201), 3: (3, 103), 4: (None, 204), 5: (None, 105), 6: (None, 206)}
    assert [(r.col, r.died) for r in recovery.history(v, 4).orderBy("col").collect()] == [(1, 2), (2, None)]
    assert recovery.lookup(v, 4, 1).first().val == 104


def test_layout_plan_has_one_window_and_no_python(toy):
    plan = grid.layout_full(toy)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Window") >= 1 and "Python" not in plan and "Arrow" not in plan


def test_metadata(toy):
    got = {(r.col, r.died): (r.n, r.min_key, r.max_key) for r in chunks.metadata(grid.layout_full(toy)).collect()}
    assert got[3, None] == (3, 5, 7) and got[0, 2] == (1, 1, 1)
    assert tracker.interval_sizes(toy).count() == 4


def gates(spark):
    import random

    rnd = random.Random(4)
    return spark.createDataFrame([("x" if k % 3 else "y", c, k, c) for c in range(9) for k in rnd.sample(range(60), 18)], "table_id string, col bigint, key bigint, val bigint")


@pytest.mark.parametrize("cfg", [GridConfig(), GridConfig(r_bp=2500), GridConfig(r_bp=2500, ratio_base="target"), GridConfig(stages=("bloom",), bloom_hashes=1, bloom_bits=31), GridConfig(stages=(), lineage_every=3), GridConfig(shards=3, r_bp=2500)])
def test_waves_equal_the_replay_with_their_counters(spark, cfg):
    d = gates(spark).where("col < 6").cache()
    if cfg.shards > 1:
        assert found(grid.layout_selective(d, cfg, replay_rows=0).select(*grid.VERSIONS)) == found(grid.layout_selective(d, cfg))
        return
    state, log = grid.waves(d, cfg)
    assert found(state) == found(grid.layout_selective(d, cfg))
    two = grid.extraction_log(d, cfg)
    assert found(log.select(*two.columns)) == found(two)


def test_pairs_of_chunks(spark):
    d = gates(spark)
    rows = {}
    for r in d.collect():
        rows.setdefault((r.table_id, r.col), set()).add(r.key)
    pairs = [(t, i, j) for t, i in rows for u, j in rows if t == u and i < j]
    assert found(filters.exact_pairs(d)) == sorted(((t, i, j, len(rows[t, i] & rows[t, j])) for t, i, j in pairs if rows[t, i] & rows[t, j]), key=str)
    near = lambda a, b: min(a) <= max(b) and min(b) <= max(a)
    far = d.withColumn("key", F.expr("key div 20 + col * 2"))
    held = {}
    for r in far.collect():
        held.setdefault((r.table_id, r.col), set()).add(r.key)
    for parts in (1, 3, 64):
        assert found(filters.range_gate(chunks.metadata(far.distinct()), parts)) == sorted(((t, i, j) for t, i, j in pairs if near(held[t, i], held[t, j])), key=str)


@pytest.mark.parametrize("rule", ["cost", "fixed", "history"])
def test_resets_recover_every_checkpoint(spark, tmp_path, rule):
    d = gates(spark).cache()
    for cfg in (None, GridConfig(stages=("exact",), r_bp=1500)):
        path = str(tmp_path / f"{rule}{cfg is None}")
        r = reset.run(d, GridConfig(reset=rule, reset_every=3)).cache()
        assert not r.where("reset").isEmpty()
        reset.apply(d, r, path, cfg)
        for c in range(9):
            assert found(reset.recover(spark, path, c, dedup=cfg is not None)) == found(recovery.incremental(d, c)), (rule, c)


def test_reset_rules_see_no_later_interval(spark):
    d = gates(spark)
    cfg = GridConfig(reset="cost", blocking="g2c+c2s")
    whole = reset.run(d, cfg)
    for c in (3, 6):
        assert found(reset.run(d.where(F.col("col") <= c), cfg)) == found(whole.where(F.col("c") <= c))
    sizes = spark.createDataFrame([("x", 500), ("y", 400)], "table_id string, keys bigint")
    assert {(r.table_id, r.full) for r in reset.run(d, cfg, sizes).collect()} == {("x", 500), ("y", 400)}
    gap = spark.createDataFrame([("x", 0, 1, 1), ("x", 4, 1, 1)], "table_id string, col bigint, key bigint, val bigint")
    assert [r.n for r in reset.run(gap, GridConfig()).orderBy("c").collect()] == [1, 0, 0, 0, 1]


def test_storage_counts_what_stands(spark):
    d = gates(spark).cache()
    cfg = GridConfig()
    v = grid.layout_full(d)
    last = {r.table_id: r for r in metrics.grid_storage(v, cfg).where("c = 8").collect()}
    for r in metrics.stored(v, cfg).collect():
        x = last[r.table_id]
        assert (r.rows, r.dead_rows, r.chunks, r.live) == (x.rows, x.dead, x.chunks, x.live) and r.rows == d.where(F.col("table_id") == r.table_id).count()
        assert r.bytes == (r.rows + r.dead_rows) * cfg.row_bytes + 48 * r.chunks + metrics.filter_bytes(cfg) * r.live
    for c in (2, 5):  # a prefix of the history leaves what the whole had then
        part = {r.table_id: tuple(r)[1:] for r in metrics.stored(grid.layout_full(d.where(F.col("col") <= c)), cfg).drop("bytes").collect()}
        assert part == {r.table_id: (r.rows, r.dead, r.chunks, r.live) for r in metrics.grid_storage(v, cfg).where(F.col("c") == c).collect()}
    plain, bundled = (metrics.loads(d, v, b).where("strategy = 'grid'").agg(F.sum("files")).first()[0] for b in (False, True))
    assert bundled < plain


def test_a_filter_is_probed_once_for_its_chunk():
    import pandas as pd

    from chunkgrid.functions import udfs

    keys = np.arange(5000) * 7
    packed_ = pd.DataFrame({"packed": [udfs.pack(keys)]})
    assert udfs.missed(pd.DataFrame({"key": keys}), packed_)["missed"].tolist() == [0]
    assert udfs.missed(pd.DataFrame({"key": keys + 1}), packed_)["missed"].iloc[0] > 4500
