"""Decisions of selective extraction for tables of any size, without a job for each interval.

Whether interval j extracts from chunk i depends on what the intervals before j have pulled out of i, and on no
other chunk. So under any guess of the decisions, the counts of keys that i still shares with j are right for each i
up to and with its first wrong decision. Guesses are weighed anew, all pairs of chunks at once, until none
changes: then all are right, and each pass has put at least one more interval of every chunk right.

Touches stand packed, whole keys together, four bytes each. A pass leaves one count for each pair of chunks.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chunkgrid.config import BLOOM_A, BLOOM_B, GridConfig

BLOCK = "table_id string, touches binary, keys binary"
LOG = "table_id string, j bigint, pairs bigint, range_passed bigint, bloom_passed bigint, extracted bigint, loaded_rows bigint, useless_loads bigint, rewritten_rows bigint, moved_rows bigint"
COUNT = "g int, table_id string, i bigint, j bigint, n bigint"
FILTER = "g int, table_id string, i bigint, died bigint, bits binary"
BLOCK_ROWS = 1 << 20
#: Blocks stand in a part for each core, up to so many.
PARTS = 4096
#: A task takes so many blocks at a time.
BLOCKS = 8
#: Up to so many pairs of chunks are counted in place, 2 MB for each table and configuration; more by sorting.
DENSE = 1 << 18


def by_key(d: DataFrame, *columns: str) -> DataFrame:
    """d's table_id and columns, sorted by (table_id, key, col) within partitions that hold whole keys, and ``first`` at
    the first touch of each. Touches that repeat an interval go. A null key equals no other."""
    w = Window.partitionBy("table_id", "key").orderBy("col")
    rows = d.select("table_id", "key", "col", *[c for c in columns if c not in ("key", "col")]).withColumn("prev", F.lag("col").over(w))
    return rows.where("prev IS NULL OR prev < col").withColumn("first", F.col("prev").isNull() | F.col("key").isNull()).select("table_id", *columns, "first")


def whole_keys(batches):
    """Over batches of by_key: (table, columns, first) of whole keys of one table."""
    held, rows, table = [], 0, None

    def joined(parts):
        return [pa.concat_arrays(c) for c in zip(*parts, strict=True)]

    for batch in batches:
        runs = pc.run_end_encode(batch.column(0))
        begin = 0
        for name, end in zip(runs.values.to_pylist(), runs.run_ends.to_pylist(), strict=True):
            if name != table and held:
                yield table, *_parted(joined(held))
                held, rows = [], 0
            table = name
            held.append([c.slice(begin, end - begin) for c in batch.columns[1:]])
            rows, begin = rows + end - begin, end
            if rows >= BLOCK_ROWS:
                columns = joined(held)
                at = int(np.flatnonzero(columns[-1].to_numpy(zero_copy_only=False))[-1])
                if at:
                    yield table, *_parted([c.slice(0, at) for c in columns])
                held, rows = [[c.slice(at) for c in columns]], len(columns[-1]) - at
    if held:
        yield table, *_parted(joined(held))


def _parted(columns):
    return columns[:-1], columns[-1].to_numpy(zero_copy_only=False)


def pack(d: DataFrame, keys: bool = False) -> DataFrame:
    """BLOCK for the touches of d (table_id, key, col), a log or deltas; with keys also what filters hash of each key."""
    from chunkgrid.operators.grid import _cut

    return _cut(by_key(d, "col", *(["key"] if keys else [])).mapInArrow(_packed, BLOCK), PARTS)


def _packed(batches):
    for table, columns, first in whole_keys(batches):
        touches = columns[0].to_numpy().astype(np.int32) << 1 | first
        kept = [(pc.fill_null(c, 0).to_numpy() % 1000003).astype(np.int32).tobytes() for c in columns[1:]] or [None]
        yield pa.RecordBatch.from_arrays([pa.array([table], pa.string()), pa.array([touches.tobytes()], pa.binary()), pa.array(kept, pa.binary())], ["table_id", "touches", "keys"])


# ---- within a block ------------------------------------------------------------------------------


def _unpacked(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    """col of each touch, and where the touches of its key end."""
    x = np.frombuffer(blob, np.int32)
    starts = np.flatnonzero(x & 1)
    ends = np.append(starts[1:], len(x))
    return (x >> 1).astype(np.int64), np.repeat(ends, ends - starts)


def _met(col: np.ndarray, end: np.ndarray, t: int, won):
    """(places, later touches, pair, extracted) of live versions and the later touches of their keys, one after another."""
    at, step = np.arange(len(col)), 1
    while len(at := at[at + step < end[at]]):
        pair = col[at] * t + col[at + step]
        hit = won(pair)
        yield at, col[at + step], pair, hit
        at, step = at[~hit], step + 1


def _test(pairs: np.ndarray | None, t: int):
    """A function over pairs: whether they extract. None: all do."""
    if pairs is None:
        return lambda x: np.ones(len(x), bool)
    if t * t <= DENSE:
        held = np.zeros(t * t, bool)
        held[pairs] = True
        return lambda x: held[x]
    return lambda x: np.isin(x, pairs)


def _died(col: np.ndarray, end: np.ndarray, t: int, won) -> np.ndarray:
    out = np.full(len(col), -1, np.int64)
    for at, later, _, hit in _met(col, end, t, won):
        out[at[hit]] = later[hit]
    return out


class _Tally:
    def __init__(self, t: int):
        self.dense, self.parts = (np.zeros(t * t, np.int64) if t * t <= DENSE else None), []

    def add(self, pairs: np.ndarray) -> None:
        if self.dense is not None:
            self.dense += np.bincount(pairs, minlength=len(self.dense))
        else:
            self.parts.append(np.unique(pairs, return_counts=True))
            if len(self.parts) > 32:
                self.parts = [self.sums()]

    def sums(self) -> tuple[np.ndarray, np.ndarray]:
        if self.dense is not None:
            at = np.flatnonzero(self.dense)
            return at, self.dense[at]
        if not self.parts:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        pairs, back = np.unique(np.concatenate([p for p, _ in self.parts]), return_inverse=True)
        return pairs, np.bincount(back, np.concatenate([n for _, n in self.parts])).astype(np.int64)


def _count(guesses: list[dict], times: dict[str, int]):
    """Over blocks: COUNT of live keys of chunk i that interval j touches, under each guess."""

    def run(batches):
        total, tests = {}, {}
        for batch in batches:
            for table, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                t = times[table]
                col, end = _unpacked(blob.as_buffer())
                for g, guess in enumerate(guesses):
                    if table not in guess:
                        continue
                    if (g, table) not in total:
                        total[g, table], tests[g, table] = _Tally(t), _test(guess[table], t)
                    for _, _, pair, _ in _met(col, end, t, tests[g, table]):
                        total[g, table].add(pair)
        for (g, table), tally in total.items():
            pairs, n = tally.sums()
            t, k = times[table], len(pairs)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(k, g, np.int32)), pa.array([table] * k, pa.string()), pa.array(pairs // t), pa.array(pairs % t), pa.array(n)], [c.split()[0] for c in COUNT.split(", ")])

    return run


def _sized(batches):
    """Over blocks: rows of COUNT with the size of each chunk j at i = -2, and its keys never touched before at i = -1."""
    for batch in batches:
        for table, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            x = np.frombuffer(blob.as_buffer(), np.int32)
            for i, own in ((-2, x), (-1, x[x & 1 == 1])):
                j, n = np.unique(own >> 1, return_counts=True)
                k = len(j)
                yield pa.RecordBatch.from_arrays([pa.array(np.zeros(k, np.int32)), pa.array([table] * k, pa.string()), pa.array(np.full(k, i)), pa.array(j.astype(np.int64)), pa.array(n.astype(np.int64))], [c.split()[0] for c in COUNT.split(", ")])


# ---- Bloom filters of live chunks ------------------------------------------------------------------


def _hashes(keys: np.ndarray, cfg: GridConfig) -> list[np.ndarray]:
    return [(a * keys.astype(np.int64) + b) % 2147483647 % cfg.bloom_bits for a, b in list(zip(BLOOM_A, BLOOM_B, strict=True))[: cfg.bloom_hashes]]


def _filters(guesses: list[dict], cfgs: list[GridConfig], times: dict[str, int]):
    """Over blocks: FILTER of the keys of each chunk that die together (died = t: that live on), under each guess."""

    def run(batches):
        held: dict = {}
        for batch in batches:
            for table, blob, keys in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                t = times[table]
                col, end = _unpacked(blob.as_buffer())
                keys = np.frombuffer(keys.as_buffer(), np.int32)
                for g, guess in enumerate(guesses):
                    if table not in guess:
                        continue
                    died = _died(col, end, t, _test(guess[table], t))
                    chunk = col * (t + 1) + np.where(died < 0, t, died)
                    order = np.argsort(chunk, kind="stable")
                    edges = np.flatnonzero(np.append(True, np.diff(chunk[order]) > 0))
                    for a, b in zip(edges, np.append(edges[1:], len(order)), strict=True):
                        own = (g, table, int(chunk[order[a]]))
                        bits = held.setdefault(own, np.zeros(cfgs[g].bloom_bits, bool))
                        for h in _hashes(keys[order[a:b]], cfgs[g]):
                            bits[h] = True
        names = [c.split()[0] for c in FILTER.split(", ")]
        for (g, table, chunk), bits in held.items():
            t = times[table]
            yield pa.RecordBatch.from_arrays([pa.array([g], pa.int32()), pa.array([table]), pa.array([chunk // (t + 1)]), pa.array([chunk % (t + 1)]), pa.array([np.packbits(bits).tobytes()])], names)

    return run


def _standing(pdf: pd.DataFrame) -> pd.DataFrame:
    """Of one chunk's filters: at each time of death the filter of all keys that die then or later."""
    pdf = pdf.sort_values("died", ascending=False)
    out, bits = [], None
    for row in pdf.itertuples(index=False):
        own = np.frombuffer(row.bits, np.uint8)
        bits = own if bits is None else bits | own
        if out and out[-1][3] == row.died:
            out.pop()
        out.append((row.g, row.table_id, row.i, row.died, bits.tobytes()))
    return pd.DataFrame(out, columns=[c.split()[0] for c in FILTER.split(", ")])


def _hits(filters: dict, cfgs: list[GridConfig], times: dict[str, int]):
    """Over blocks: COUNT of keys of interval j that the filter of what chunk i holds before j lets pass.

    filters: of (guess, table) for each chunk its times of death, sorted, and filters.
    """

    def stack(g, table, j):
        own = [(i, blobs[k]) for i, (died, blobs) in filters[g, table].items() if i < j and (k := int(np.searchsorted(died, j))) < len(died)]
        bits = [np.unpackbits(np.frombuffer(blob, np.uint8))[: cfgs[g].bloom_bits] for _, blob in own]
        return np.array([i for i, _ in own], np.int64), (np.packbits(np.stack(bits, 1), axis=1) if own else None)

    def run(batches):
        total: dict = {}
        tables = {}
        for batch in batches:
            for table, blob, keys in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                t = times[table]
                col, _ = _unpacked(blob.as_buffer())
                order = np.argsort(col, kind="stable")
                keys = np.frombuffer(keys.as_buffer(), np.int32)[order]
                edges = np.searchsorted(col[order], np.arange(t + 1))
                for g, cfg in enumerate(cfgs):
                    if (g, table) not in filters:
                        continue
                    probes = _hashes(keys, cfg)
                    for j in range(1, t):
                        if edges[j] == edges[j + 1]:
                            continue
                        if (g, table, j) not in tables:
                            tables[g, table, j] = stack(g, table, j)
                        older, rows = tables[g, table, j]
                        for a in range(edges[j], edges[j + 1] if len(older) else 0, 1 << 15):
                            here = slice(a, min(a + (1 << 15), edges[j + 1]))
                            held = np.bitwise_and.reduce([rows[p[here]] for p in probes])
                            sums = np.unpackbits(held, axis=1)[:, : len(older)].sum(0, dtype=np.int64)
                            total[g, table, j] = total.get((g, table, j), 0) + sums
        for (g, table, j), sums in total.items():
            i, k = tables[g, table, j][0], len(sums)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(k, g, np.int32)), pa.array([table] * k, pa.string()), pa.array(i), pa.array(np.full(k, j)), pa.array(sums)], [c.split()[0] for c in COUNT.split(", ")])

    return run


# ---- on the driver: counts of pairs of chunks, never keys -------------------------------------------


def _collected(blocks: DataFrame, frame) -> list:
    """Rows of frame(blocks), whose functions take a few blocks at a time."""
    conf, name = blocks.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = conf.get(name)
    conf.set(name, str(BLOCKS))
    try:
        return frame(blocks).collect()
    finally:
        conf.set(name, before)


def _counted(blocks: DataFrame, f) -> list[tuple]:
    return _collected(blocks, lambda b: b.mapInArrow(f, COUNT).groupBy("g", "table_id", "i", "j").agg(F.sum("n").alias("n")))


def _chunk_filters(blocks: DataFrame, f) -> list[tuple]:
    return _collected(blocks, lambda b: b.mapInArrow(f, FILTER).groupBy("g", "table_id", "i").applyInPandas(_standing, FILTER))


def _summed(rows: list[tuple]) -> dict[tuple[int, str], tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Of rows of COUNT (i, j, n) by (guess, table), sorted."""
    parts: dict = {}
    for g, table, i, j, n in rows:
        parts.setdefault((g, table), []).append((i, j, n))
    return {key: tuple(np.array(sorted(own), np.int64).T) for key, own in parts.items()}


def filters_decide(cfg: GridConfig) -> bool:
    """Whether the Bloom gate can stop what the exact one would pass. No key that is held misses its filter, so
    the hit ratio is at least the ratio of shared keys."""
    return "bloom" in cfg.stages and not ("exact" in cfg.stages and cfg.exact_bp >= cfg.bloom_bp)


@dataclass
class Decided:
    """For each table: t, the size of each chunk, first touches, next touches; of each configuration the pairs that
    extract with their counts: (i, j, moved, rows of i before j)."""

    spark: SparkSession
    times: dict[str, int]
    size: dict[str, np.ndarray] = field(default_factory=dict)
    fresh: dict[str, np.ndarray] = field(default_factory=dict)
    next: dict[str, tuple] = field(default_factory=dict)
    won: list[dict[str, tuple]] = field(default_factory=list)

    def touches(self) -> DataFrame:
        """(table_id, col, prev, n): as reset.touch_ages."""
        return self.spark.createDataFrame(self.touch_rows(), "table_id string, col bigint, prev bigint, n bigint")

    def sizes(self, k: int = 0) -> DataFrame:
        """(table_id, col, died, n): the chunks of the layout under configuration k."""
        return self.spark.createDataFrame(self.size_rows(k), "table_id string, col bigint, died bigint, n bigint")

    def log(self, k: int = 0) -> DataFrame:
        """Counters of each insert where every live chunk meets the exact gate, or none: as grid.extraction_log."""
        return self.spark.createDataFrame(self.log_rows(k), LOG)

    def touch_rows(self) -> list[tuple]:
        rows = []
        for table in self.times:
            rows += [(table, c, -1, n) for c, n in enumerate(self.fresh[table].tolist()) if n]
            rows += [(table, c, p, n) for p, c, n in zip(*(x.tolist() for x in self.next[table]), strict=True)]
        return rows

    def size_rows(self, k: int = 0) -> list[tuple]:
        rows = []
        for table, (i, j, moved, _) in self.won[k].items():
            rows += zip([table] * len(i), i.tolist(), j.tolist(), moved.tolist(), strict=True)
            left = self.size[table] - np.bincount(i, moved, self.times[table]).astype(np.int64)
            rows += [(table, c, None, n) for c, n in enumerate(left.tolist()) if n]
        return rows

    def log_rows(self, k: int = 0) -> list[tuple]:
        rows = []
        for table, (i, j, moved, before) in self.won[k].items():
            t, size = self.times[table], self.size[table]
            sums = lambda at, n=None, t=t: np.bincount(at, n, t + 1).astype(np.int64)[:t]
            gone = sums(j[moved == before])
            there, out = (size > 0).astype(np.int64), sums(j, moved)
            # before interval j: chunks born and emptied, rows born and pulled out
            pairs = np.cumsum(there) - there - (np.cumsum(gone) - gone)
            loaded = np.cumsum(size) - size - (np.cumsum(out) - out)
            pairs, loaded = pairs * there, loaded * there
            won, rewritten = sums(j), sums(j, before)
            rows += [(table, c, *(int(x[c]) for x in (pairs, pairs, pairs, won, loaded, pairs - won, rewritten, out))) for c in range(1, t)]
        return rows


def decide(blocks: DataFrame, cfgs: list[GridConfig]) -> Decided:
    """Decisions under each configuration, all of them weighed in the same passes over the blocks of pack."""
    out = Decided(blocks.sparkSession, {})
    sizes = _summed(_counted(blocks, _sized))
    for (_, table), (i, j, n) in sorted(sizes.items()):
        t = out.times[table] = int(j.max()) + 1
        out.size[table], out.fresh[table] = (np.bincount(j[i == k], n[i == k], t).astype(np.int64) for k in (-2, -1))
    out.won = [{} for _ in cfgs]
    every = [GridConfig(stages=()), *cfgs]  # thorough extraction comes first: all that it guesses is right
    guesses: list[dict] = [dict.fromkeys(out.times) for _ in every]
    empty = (np.zeros(0, np.int64),) * 3
    while any(guesses):
        counts = _summed(_counted(blocks, _count(guesses, out.times)))
        hits = _hit_counts(blocks, guesses, every, out.times)
        following: list[dict] = [{} for _ in every]
        for g, cfg in enumerate(every):
            for table, guess in guesses[g].items():
                t = out.times[table]
                i, j, n = counts.get((g, table), empty)
                pair = i * t + j
                now = np.ones(len(pair), bool) if guess is None else np.isin(pair, guess)
                pulled = np.cumsum(np.where(now, n, 0)) - np.where(now, n, 0)
                heads = np.flatnonzero(np.append(True, np.diff(i) > 0))[: len(i)]
                before = out.size[table][i] - pulled + np.repeat(pulled[heads], np.diff(np.append(heads, len(i))))
                base = out.size[table][j] if cfg.ratio_base == "new" else before
                ok = n * 10000 > (cfg.exact_bp * base if "exact" in cfg.stages else 0)
                if filters_decide(cfg):
                    hi, hj, hn = hits.get((g, table), empty)
                    ok &= np.append(hn, 0)[np.searchsorted(hi * t + hj, pair)] * 10000 > cfg.bloom_bp * base  # each pair that shares a key has hits
                if (ok == now).all():
                    if g:
                        out.won[g - 1][table] = i[ok], j[ok], n[ok], before[ok]
                    else:
                        out.next[table] = i, j, n
                else:
                    following[g][table] = pair[ok]
        guesses = following
    return out


def _hit_counts(blocks: DataFrame, guesses: list[dict], cfgs: list[GridConfig], times: dict[str, int]) -> dict:
    own = [guess if filters_decide(cfg) else {} for guess, cfg in zip(guesses, cfgs, strict=True)]
    if not any(own):
        return {}
    filters: dict = {}
    for g, table, i, at, bits in sorted(map(tuple, _chunk_filters(blocks, _filters(own, cfgs, times)))):
        died, blobs = filters.setdefault((g, table), {}).setdefault(i, ([], []))
        died.append(at)
        blobs.append(bytes(bits))
    return _summed(_counted(blocks, _hits(filters, cfgs, times)))


def decided(d: DataFrame, *cfgs: GridConfig) -> Decided:
    return decide(pack(d, any(map(filters_decide, cfgs))), list(cfgs))


def layout(d: DataFrame, cfg: GridConfig) -> DataFrame:
    """Rows (table_id, key, col, died, val) of the layout under the gates."""
    out = decided(d, cfg)
    times, won = out.times, {table: i * out.times[table] + j for table, (i, j, _, _) in out.won[0].items()}

    def run(batches):
        tests = {}
        for table, (key, col, val), first in whole_keys(batches):
            if table not in tests:
                tests[table] = _test(won[table], times[table])
            at = np.flatnonzero(first)
            ends = np.append(at[1:], len(first))
            died = _died(col.to_numpy(), np.repeat(ends, ends - at), times[table], tests[table])
            yield pa.RecordBatch.from_arrays([pa.array([table] * len(first), pa.string()), key, col, pa.array(died, mask=died < 0), val], ["table_id", "key", "col", "died", "val"])

    return by_key(d, "key", "col", "val").mapInArrow(run, "table_id string, key bigint, col bigint, died bigint, val bigint")
