"""Near-duplicate vectors by int8 tile products with rigorous error bounds.

Equal vectors are one row with a number of copies. The rows are dealt by hash into blocks of bounded
size, and each pair of blocks is one task. There a product of the rows quantised to int8 is exact in
float32, and each row's quantisation error bounds what the true cosine can be; only pairs that may
reach the threshold are computed again in double precision. A task returns link counts and a star
forest of its links, never the links themselves.
"""

from __future__ import annotations

from math import ceil

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgrid.llm.components import components, star_links
from chunkgrid.llm.store import cut, join_copies

THRESHOLD = 0.9
BLOCK_ROWS = 4096
EXACT_PAIRS = 1 << 16
#: Products of int8 values stay below 2^24 over so many dimensions, so float32 sums them exactly.
EXACT_DIMS = 1024
#: Room for the rounding of a few float32 factors, 6e-8 each, relative to cosines of at most 1.
SLACK = 1e-5


def quantise(unit: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """int8 rows (as float32), their scales, and the length of what quantising has changed."""
    scale = np.maximum(np.abs(unit).max(1), 1e-300) / 127
    q = np.rint(unit / scale[:, None])
    return q.astype(np.int8).astype(np.float32), scale, np.linalg.norm(unit - q * scale[:, None], axis=1)


def units(rows: np.ndarray) -> np.ndarray:
    rows = rows.astype(np.float64)
    rows = rows / np.abs(rows).max(1, keepdims=True)
    return rows / np.sqrt((rows * rows).sum(1, keepdims=True))


def linked(a: np.ndarray, b: np.ndarray, same: bool, threshold: float = THRESHOLD) -> tuple[np.ndarray, np.ndarray]:
    """Places (i, j) with cosine at least the threshold; i < j if both are the same block. a, b: unit rows."""
    qa, sa, ea = quantise(a)
    qb, sb, eb = (qa, sa, ea) if same else quantise(b)
    # |a.b - sa sb qa.qb| <= ea |b'| + |a'| eb + ea eb, with |a'| <= 1 + ea for the quantised row a'
    most = eb.max() if len(eb) else 0.0
    room = ea * (1 + most) + (1 + ea) * most + ea * most + SLACK
    least = ((threshold - room) / sa).astype(np.float32)
    out_i, out_j = [], []
    for at in range(0, len(a), 1024):
        g = qa[at : at + 1024, :EXACT_DIMS] @ qb[:, :EXACT_DIMS].T
        if qa.shape[1] > EXACT_DIMS:
            g = g.astype(np.float64)
            for d in range(EXACT_DIMS, qa.shape[1], EXACT_DIMS):
                g += qa[at : at + 1024, d : d + EXACT_DIMS] @ qb[:, d : d + EXACT_DIMS].T
        g *= sb.astype(g.dtype)
        i, j = np.nonzero(g >= least[at : at + 1024, None])
        i += at
        if same:
            i, j = i[i < j], j[i < j]
        for k in range(0, len(i), EXACT_PAIRS):
            x, y = i[k : k + EXACT_PAIRS], j[k : k + EXACT_PAIRS]
            good = np.einsum("ij,ij->i", a[x], b[y]) >= threshold
            out_i.append(x[good])
            out_j.append(y[good])
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *out_i]), np.concatenate([none, *out_j])


def _blobs(kind: str):
    def pack(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        rows = np.stack(pdf["vector"].to_numpy()).astype(kind)
        return pd.DataFrame({"dim": [key[0]], "block": [key[1]], "ids": [pdf["rep"].to_numpy(np.int64).tobytes()], "copies": [pdf["copies"].to_numpy(np.int64).tobytes()], "rows": [rows.tobytes()]})

    return pack


def _tile(kind: str, threshold: float):
    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        dim, low, high = key
        pdf = pdf.sort_values("block")
        parts = [(np.frombuffer(r.ids, np.int64), np.frombuffer(r.copies, np.int64), units(np.frombuffer(r.rows, kind).reshape(-1, dim))) for r in pdf.itertuples()]
        if low != high and len(parts) < 2:
            return pd.DataFrame({"a": [], "b": [], "n": []}).astype("int64")
        (ids_a, n_a, a), (ids_b, n_b, b) = parts[0], parts[-1]
        i, j = linked(a, b, low == high, threshold)
        count_a, count_b = np.bincount(i, n_b[j], len(a)), np.bincount(j, n_a[i], len(b))
        ids = np.concatenate([ids_a, ids_b])
        counts = np.concatenate([count_a, count_b]).astype(np.int64)
        x, y = star_links(ids_a[i], ids_b[j])
        some = counts > 0
        none = np.full(len(x), 0)
        return pd.DataFrame({"a": np.concatenate([ids[some], x]), "b": np.concatenate([ids[some], y]), "n": np.concatenate([counts[some], none])}).astype("int64")

    return run


def near_duplicates(vectors: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding", threshold: float = THRESHOLD, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """(vec_id, n_links, component_id, kept), a row for each row of vectors; other columns are not read.

    Vectors that are null, empty, zero, or hold null or non-finite components, and rows without
    vec_id, link with nothing: they have no links and are their own component. Vectors of different
    lengths don't link. Rows that repeat a vec_id count as separate vectors and share a component.
    """
    kind = "<f4" if "float" in vectors.schema[embedding].dataType.simpleString() else "<f8"
    cast = "array<float>" if kind == "<f4" else "array<double>"
    rows = vectors.select(F.col(vec_id).alias("vec_id"), F.col(embedding).cast(cast).alias("vector"))
    sound = F.expr("vec_id IS NOT NULL AND vector IS NOT NULL AND forall(vector, x -> x IS NOT NULL AND NOT isnan(x) AND abs(x) < double('infinity')) AND exists(vector, x -> x <> 0)")
    rows = rows.withColumn("sound", F.coalesce(sound, F.lit(False)))
    good = rows.where("sound").select("vec_id", "vector")
    reps = cut(good.groupBy("vector").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies")).withColumn("dim", F.size("vector")))
    n = reps.count()
    blocks = max(1, ceil(n / block_rows))
    packed = reps.withColumn("block", F.pmod(F.xxhash64("vector"), F.lit(blocks)).cast("bigint")).groupBy("dim", "block").applyInPandas(_blobs(kind), "dim int, block bigint, ids binary, copies binary, rows binary")
    pairs = packed.select("*", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(blocks - 1).cast("bigint"))).alias("other"))
    pairs = pairs.withColumns({"low": F.least("block", "other"), "high": F.greatest("block", "other")})
    tasks = blocks * (blocks + 1) // 2
    pairs = pairs.repartition(max(1, min(tasks, 20_000)), "low", "high")
    found = cut(pairs.groupBy("dim", "low", "high").applyInPandas(_tile(kind, threshold), "a bigint, b bigint, n bigint"))
    counts = found.where("n > 0").groupBy(F.col("a").alias("rep")).agg(F.sum("n").alias("n"))
    labels = components(found.where("n = 0").select("a", "b")).select(F.col("node").alias("rep"), "label")
    known = reps.select("vector", "rep", "copies").join(counts, "rep", "left").join(labels, "rep", "left")
    known = join_copies(good, cut(known), "vector", "copies", vectors.count())
    known = known.select("vec_id", (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), F.coalesce("label", "rep").alias("component_id"))
    alone = rows.where("NOT sound").select("vec_id", F.lit(0).cast("bigint").alias("n_links"), F.col("vec_id").alias("component_id"))
    return known.unionByName(alone).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def query(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


SQL = f"""
WITH RECURSIVE sound AS (
    SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings
    WHERE len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), links AS (
    SELECT a.vec_id AS a, b.vec_id AS b FROM sound a JOIN sound b ON a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
    WHERE list_cosine_similarity(a.v, b.v) >= {THRESHOLD}
), reach AS (
    SELECT vec_id AS a, vec_id AS b FROM embeddings
    UNION
    SELECT reach.a, links.b FROM reach JOIN links ON links.a = reach.b
), least AS (
    SELECT a AS vec_id, min(b) AS component_id FROM reach GROUP BY a
), counts AS (
    SELECT a AS vec_id, count(*) AS n FROM links GROUP BY a
)
SELECT vec_id, coalesce(n, 0)::BIGINT AS n_links, component_id, vec_id = component_id AS kept
FROM least LEFT JOIN counts USING (vec_id)
"""
