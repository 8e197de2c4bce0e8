"""Arrow functions for packed Bloom filters, and table functions for the grid's geometry.

They are made when asked for, since Spark wants a session for that.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from chunkgrid.config import BLOOM_A, BLOOM_B
from chunkgrid.operators.filters import bloom_size


def pack(keys: np.ndarray, fpp: float = 0.01) -> bytes:
    """A filter of the keys, sized for the rate of false positives."""
    m = (bloom_size(max(1, len(keys)), fpp) + 7) // 8 * 8
    bits = np.zeros(m, bool)
    for a, b in zip(BLOOM_A, BLOOM_B, strict=True):
        bits[(a * (keys % 1000003) + b) % 2147483647 % m] = True
    return np.packbits(bits).tobytes()


def probe(packed: bytes, keys: np.ndarray) -> np.ndarray:
    """Whether the filter may hold each key."""
    bits = np.unpackbits(np.frombuffer(packed, np.uint8)).astype(bool)
    return np.all([bits[(a * (keys % 1000003) + b) % 2147483647 % len(bits)] for a, b in zip(BLOOM_A, BLOOM_B, strict=True)], axis=0)


def bloom_pack():
    """Aggregate function: the keys of a group to a packed filter."""

    def run(keys: pd.Series) -> bytes:
        return pack(keys.dropna().to_numpy(np.int64))

    return F.pandas_udf(run, "binary")


def bloom_probe():
    """Function (packed, key) to whether the filter may hold the key; a null key is in none."""

    def run(packed: pd.Series, key: pd.Series) -> pd.Series:
        out = np.zeros(len(key), bool)
        for blob, rows in packed.groupby(packed).groups.items():
            at = packed.index.get_indexer(rows)
            k = key.iloc[at]
            out[at] = np.where(k.isna(), False, probe(blob, k.fillna(0).to_numpy(np.int64)))
        return pd.Series(out)

    return F.pandas_udf(run, "boolean")


def missed(rows: pd.DataFrame, packed: pd.DataFrame) -> pd.DataFrame:
    """Of one chunk's keys, and the row with its filter, how many keys the filter does not hold; the filter is unpacked once."""
    keys = rows["key"].dropna().to_numpy(np.int64)
    held = probe(packed["packed"].iloc[0], keys) if len(packed) else np.zeros(len(keys), bool)
    return pd.DataFrame({"missed": [len(rows) - int(held.sum())]})


class GridCells:
    """Table function (t): every cell of a grid of t intervals."""

    def eval(self, t: int):
        for col in range(t):
            for row in range(t - col):
                yield row, col, (t - row if row else None)


class Rectangle:
    """Table function (t, c): the cells that recovery of checkpoint c reads."""

    def eval(self, t: int, c: int):
        for col in range(c + 1):
            for row in range(t - c):
                yield row, col, (t - row if row else None)


def register(spark: SparkSession) -> None:
    """Makes grid_cells(t), grid_rectangle(t, c) and bloom_probe(packed, key) known to SQL."""
    kind = "row bigint, col bigint, died bigint"
    spark.udtf.register("grid_cells", F.udtf(GridCells, returnType=kind))
    spark.udtf.register("grid_rectangle", F.udtf(Rectangle, returnType=kind))
    spark.udf.register("bloom_probe", bloom_probe())
