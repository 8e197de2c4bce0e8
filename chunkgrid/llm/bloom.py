"""Blocked Bloom filters as DataFrames: a key has one bit in each word of one block. JVM expressions only."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chunkgrid.llm.store import spare

BITS_PER_KEY = 16
WORDS = 8  # of 64 bits: a block is one cache line
#: Filters that only save work stop growing at so many blocks, 8 MB; beyond that they let more through.
MOST_BLOCKS = 1 << 17


def blocks_for(keys: int) -> int:
    return max(1, -(-keys * BITS_PER_KEY // (64 * WORDS)))


def bits(key: Column) -> list[Column]:
    """One bit for each word of the key's block."""
    h = F.xxhash64(F.lit("bit"), key)
    return [F.call_function("shiftleft", F.lit(1).cast("bigint"), F.shiftright(h, 6 * i).bitwiseAND(63).cast("int")) for i in range(WORDS)]


def block(key: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(F.lit("block"), key), F.lit(blocks))


def filled(keys: DataFrame, blocks: int) -> DataFrame:
    """(block, w0..w7) of the column ``key``; blocks without a key have no row."""
    words = keys.select(block(F.col("key"), blocks).alias("block"), *[b.alias(f"w{i}") for i, b in enumerate(bits(F.col("key")))])
    return words.groupBy("block").agg(*[F.bit_or(f"w{i}").alias(f"w{i}") for i in range(WORDS)])


def hit(key: Column) -> Column:
    """Of rows that have met their block: whether it may hold the key."""
    return reduce(lambda a, b: a & b, [F.col(f"w{i}").bitwiseAND(b) != 0 for i, b in enumerate(bits(key))])


def may_hold(rows: DataFrame, column: str, keys: DataFrame, count: int) -> DataFrame:
    """The rows whose column may be among keys (one column, ``key``, about ``count`` of them), and few others.

    For the side of a join that would be shuffled whole. The filter is broadcast, at most MOST_BLOCKS blocks.
    """
    blocks = min(blocks_for(count), MOST_BLOCKS)
    place = spare(rows, "_block")
    held = filled(keys, blocks).withColumnRenamed("block", place)
    met = rows.withColumn(place, block(F.col(column), blocks)).join(F.broadcast(held), place)
    return met.where(hit(F.col(column))).select(*rows.columns)
