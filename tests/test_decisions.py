"""Decisions by passes over all pairs of chunks, against the replay of one interval after another.

Those with ``spark`` run the whole way; the others run a pass's own functions over packed touches, without a session.
"""

import random

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest

from chunkgrid.config import GridConfig
from chunkgrid.functions import metrics
from chunkgrid.operators import chunks, decisions, grid, recovery, reset
from chunkgrid.plans.grid_queries import QUERIES

CFGS = [
    GridConfig(), GridConfig(r_bp=0), GridConfig(r_bp=2500), GridConfig(r_bp=3400, stages=("exact",)), GridConfig(r_bp=2500, ratio_base="target"), GridConfig(stages=("range", "bloom")),
    GridConfig(r_bp=4000, stages=("bloom",), bloom_hashes=1, bloom_bits=31), GridConfig(r_bp=1000, r_bloom_bp=3500, bloom_hashes=2, bloom_bits=61), GridConfig(r_bp=4000, stages=("bloom",), bloom_bits=97, ratio_base="target"), GridConfig(stages=()),
]


def found(df):
    return sorted(map(tuple, df.collect()), key=str)


def touched(seed):
    """Distinct (table, key, col), without an interval."""
    rnd = random.Random(seed)
    return [("x" if k % 3 else "y", k, c) for c in range(9) if c != 4 for k in rnd.sample(range(60), rnd.randint(1, 30))]


class Blocks(list):
    """Blocks of three partitions."""

    sparkSession = None


def packed(rows, keys):
    out = Blocks()
    for part in range(3):
        own = sorted(r for r in rows if r[1] % 3 == part)
        first = [i == 0 or own[i - 1][:2] != r[:2] for i, r in enumerate(own)]
        columns = {"table_id": pa.array([r[0] for r in own]), "col": pa.array([r[2] for r in own]), "key": pa.array([r[1] for r in own]), "first": pa.array(first)}
        if not keys:
            del columns["key"]
        out.append(list(decisions._packed(iter(pa.table(columns).to_batches(max_chunksize=7)))))
    return out


def counted(blocks, f):
    sums = {}
    for part in blocks:
        for batch in f(iter(part)):
            for *pair, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                sums[tuple(pair)] = sums.get(tuple(pair), 0) + n
    return [(*pair, n) for pair, n in sums.items()]


def chunk_filters(blocks, f):
    rows = pd.DataFrame([r for part in blocks for batch in f(iter(part)) for r in batch.to_pylist()])
    return [tuple(r) for _, own in rows.groupby(["g", "table_id", "i"]) for r in decisions._standing(own).itertuples(index=False)]


@pytest.fixture
def local(monkeypatch):
    monkeypatch.setattr(decisions, "_counted", counted)
    monkeypatch.setattr(decisions, "_chunk_filters", chunk_filters)


@pytest.mark.parametrize("cfg", CFGS)
@pytest.mark.parametrize("dense, rows", [(1 << 22, 1 << 20), (0, 5)])
def test_passes_equal_the_replay(local, monkeypatch, cfg, dense, rows):
    monkeypatch.setattr(decisions, "DENSE", dense)
    monkeypatch.setattr(decisions, "BLOCK_ROWS", rows)
    for seed in range(4):
        log = touched(seed)
        cfgs = [GridConfig(r_bp=700), cfg]
        made = decisions.decide(packed(log, any(map(decisions.filters_decide, cfgs))), cfgs)
        want, counters = {}, []
        for t in ("x", "y"):
            key, col = (np.array([r[i] for r in log if r[0] == t]) for i in (1, 2))
            died, own = grid.replay_shard(key, col, cfg)
            for c, j in zip(col.tolist(), died.tolist(), strict=True):
                at = t, c, None if j < 0 else j
                want[at] = want.get(at, 0) + 1
            counters += [(t, *map(int, r)) for r in own]
        assert {r[:3]: r[3] for r in made.size_rows(1)} == want
        if set(cfg.stages) <= {"exact"}:
            assert sorted(made.log_rows(1)) == sorted(counters)


def test_touches_and_lists(local):
    log = touched(7)
    made = decisions.decide(packed(log, False), [])
    before = lambda r: max((c for t, k, c in log if (t, k) == r[:2] and c < r[2]), default=-1)
    want = {}
    for r in log:
        at = r[0], r[2], before(r)
        want[at] = want.get(at, 0) + 1
    assert {r[:3]: r[3] for r in made.touch_rows()} == want
    # baselines are 2 and 5; touches of theirs are in no list
    lists = {(t, c): None if c in (2, 5) else (c > 2) + (c > 5) for t in ("x", "y") for c in range(9)}
    want = {}
    for t, k, c in log:
        if lists[t, c] is not None:
            later = [j for u, i, j in log if (u, i) == (t, k) and j > c and lists[t, j] == lists[t, c]]
            at = t, lists[t, c], c, min(later, default=None)
            want[at] = want.get(at, 0) + 1
    assert {r[:4]: r[4] for r in reset.list_rows(made.touch_rows(), lists)} == want


def deltas(spark):
    return spark.createDataFrame([(t, c, k, 10 * c + k) for t, k, c in touched(5)], "table_id string, col bigint, key bigint, val bigint")


@pytest.mark.parametrize("cfg", CFGS)
def test_large_tables_take_no_job_for_each_interval(spark, monkeypatch, cfg):
    d = deltas(spark)
    want = grid.layout_selective(d, cfg).cache()
    made = decisions.decided(d.unionByName(d), cfg)
    assert found(made.sizes()) == found(chunks.sizes(want))
    assert found(made.touches()) == found(reset.touch_ages(d).withColumnRenamed("c", "col").select("table_id", "col", "prev", "n"))
    counters = found(grid.extraction_log(d, cfg))
    monkeypatch.setattr(grid, "waves", None)
    assert found(grid.layout_selective(d, cfg, replay_rows=0)) == found(want)
    if set(cfg.stages) <= {"exact"}:
        assert found(grid.extraction_log(d, cfg, replay_rows=0)) == counters


def test_measures_take_sums(spark):
    d, cfg = deltas(spark), GridConfig(r_bp=2500, stages=("exact",))
    v, made = grid.layout_selective(d, cfg).cache(), decisions.decided(d, cfg)
    for a, b in ((metrics.loads(d, v), metrics.loads(made.touches(), made.sizes())), (metrics.stored(v, cfg), metrics.stored(made.sizes(), cfg)), (recovery.profile(v), recovery.profile(made.sizes()))):
        assert found(a) == found(b)
    log = grid.extraction_log(d, cfg)
    assert found(metrics.writes(d, log)) == found(metrics.writes(made.touches(), made.log()))
    marks = reset.run(made.touches(), GridConfig(reset="fixed", reset_every=3)).cache()
    assert found(marks) == found(reset.run(d, GridConfig(reset="fixed", reset_every=3)))
    want = reset.layout_with_resets(d, marks).groupBy("table_id", "epoch", "col", "died").count()
    assert found(reset.list_sizes(made.touches(), marks)) == found(want)


def test_state_diff_counts_repeats(spark):
    make = lambda *v: spark.createDataFrame([("t", 1, x) for x in v], "table_id string, key bigint, val bigint")
    assert tuple(metrics.state_diff(make(1, 1, None, 2), make(1, None, 3)).first()) == (2, 1)
    assert tuple(metrics.state_diff(make(), make()).first()) == (0, 0)


@pytest.mark.parametrize("name", ["grid_bloom_only", "grid_r_sweep", "w_r_sensitivity", "w_overall_storage", "w_sharded", "state_equality"])
def test_queries_of_large_tables(spark, sf, monkeypatch, name):
    want = found(QUERIES[name](spark, sf))
    monkeypatch.setattr(grid, "REPLAY_ROWS", 0)
    monkeypatch.setattr(grid, "waves", None)
    assert found(QUERIES[name](spark, sf)) == want
