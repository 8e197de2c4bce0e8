"""Connected components of links that stay distributed, by alternating star contraction."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgrid.llm.store import cut


def local_labels(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest node that each of nodes 0..n-1 reaches over links a-b."""
    label = np.arange(n)
    while True:
        x, y = label[a], label[b]
        open_ = x != y
        a, b, x, y = a[open_], b[open_], x[open_], y[open_]
        if not len(a):
            return label
        # x and y are roots here; of several links that hook a root the others stay open
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while (label != (up := label[label])).any():
            label = up


def star_links(ids_a: np.ndarray, ids_b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """As few links that join the same ids: each to the smallest id that it reaches."""
    if not len(ids_a):
        return ids_a, ids_b
    nodes, at = np.unique(np.concatenate([ids_a, ids_b]), return_inverse=True)
    label = local_labels(len(nodes), at[: len(ids_a)], at[len(ids_a) :])
    out = np.flatnonzero(label != np.arange(len(nodes)))
    return nodes[out], nodes[label[out]]


def _thin(batches):
    for batch in batches:
        a, b = star_links(batch.column(0).to_numpy(), batch.column(1).to_numpy())
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])


#: Up to so many links, 16 bytes each, are joined within one task.
LOCAL_LINKS = 500_000


def _whole(batches):
    parts = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
    if parts:
        a, b = star_links(*map(np.concatenate, zip(*parts, strict=True)))
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["node", "label"])


def components(links: DataFrame, local_links: int = LOCAL_LINKS) -> DataFrame:
    """(node, label): for every node of links (a, b), the smallest node of its component, if that is another.

    Links with a null end and links to oneself join nothing.
    """
    links = links.select(F.col("a").cast("bigint").alias("a"), F.col("b").cast("bigint").alias("b")).where("a <> b")
    links = cut(links.mapInArrow(_thin, "a bigint, b bigint").distinct(), narrow=True)
    if links.count() <= local_links:
        return links.coalesce(1).mapInArrow(_whole, "node bigint, label bigint")
    seen = None
    while True:  # labels only fall, so this ends; the number of rounds grows with the logarithm of the longest chain
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        small = large.groupBy("a").agg(F.min("b").alias("m"))
        low2 = large.join(small, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        links = cut(low2.unionByName(small.select("a", F.col("m").alias("b"))).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), narrow=True)
        now = tuple(links.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if now == seen:
            return links.select(F.col("a").alias("node"), F.col("b").alias("label"))
        seen = now
