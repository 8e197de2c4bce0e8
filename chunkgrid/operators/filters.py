"""The three gates of selective extraction: key range, Bloom hit ratio, exact duplicate ratio.

All ratios are compared strictly and in integers: hits * 10000 > r_bp * base.
"""

from __future__ import annotations

from functools import reduce
from math import ceil, log

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgrid.config import BLOOM_A, BLOOM_B, BLOOM_BITS, GridConfig


#: The key range of a table is cut into so many parts, over which its pairs of chunks are spread.
RANGE_PARTS = 64
#: Filters of up to so many chunks, some 600 bytes each, are broadcast; more are joined by shuffle.
BROADCAST_CHUNKS = 50_000


def range_gate(meta: DataFrame, parts: int = RANGE_PARTS) -> DataFrame:
    """Pairs of an older and a newer chunk of deltas whose key ranges overlap. meta: chunks.metadata.

    Chunks meet in the parts of the key range that they touch; a pair counts in the first part that both
    do, so that a table's pairs are spread over tasks and chunks far apart never meet.
    """
    span = meta.groupBy("table_id").agg(F.min("min_key").alias("least"), F.greatest(F.lit(1).cast("bigint"), F.expr(f"(max(max_key) - min(min_key)) div {int(parts)} + 1")).alias("width"))
    m = meta.join(F.broadcast(span), "table_id").withColumns({"a": F.expr("(min_key - least) div width"), "b": F.expr("(max_key - least) div width")})
    m = m.select("table_id", "col", "min_key", "max_key", "a", F.explode(F.sequence("a", "b")).alias("part"))
    old = m.select("table_id", "part", F.col("col").alias("i"), F.col("min_key").alias("lo"), F.col("max_key").alias("hi"), F.col("a").alias("first"))
    new = m.select("table_id", "part", F.col("col").alias("j"), "min_key", "max_key", "a")
    met = old.join(new, ["table_id", "part"]).where("i < j AND part = greatest(first, a) AND lo <= max_key AND min_key <= hi")
    return met.select("table_id", "i", "j")


def bloom_size(n: int, fpp: float) -> int:
    """Bits for n keys at a rate of false positives; at least 64."""
    return max(64, ceil(-n * log(fpp) / log(2) ** 2))


def bit_list(key: str, bits: int = BLOOM_BITS, hashes: int = len(BLOOM_A)) -> list:
    """The bit of each hash function, reproducible in other engines."""
    return [((F.lit(a) * (F.col(key) % 1000003) + F.lit(b)) % 2147483647 % bits) for a, b in list(zip(BLOOM_A, BLOOM_B, strict=True))[:hashes]]


def bits_of(key: str, bits: int = BLOOM_BITS, hashes: int = len(BLOOM_A)):
    return F.array(*bit_list(key, bits, hashes))


def bloom_build(rows: DataFrame, bits: int = BLOOM_BITS, hashes: int = len(BLOOM_A)) -> DataFrame:
    """(table_id, col, bit): the set bits of each chunk's filter, as rows."""
    return rows.select("table_id", "col", F.explode(bits_of("key", bits, hashes)).alias("bit")).distinct()


def _one(bit, width: int):
    return F.call_function("shiftleft", F.lit(1).cast("bigint"), (bit % width).cast("int"))


def bloom_words(rows: DataFrame, bits: int = BLOOM_BITS, hashes: int = len(BLOOM_A)) -> DataFrame:
    """(table_id, col, word, mask): the same filters packed into 32-bit words."""
    set_ = rows.select("table_id", "col", F.explode(bits_of("key", bits, hashes)).alias("bit"))
    return set_.groupBy("table_id", "col", F.expr("bit div 32").alias("word")).agg(F.bit_or(_one(F.col("bit"), 32)).alias("mask"))


def bloom_packed(rows: DataFrame, bits: int = BLOOM_BITS, hashes: int = len(BLOOM_A)) -> DataFrame:
    """(table_id, col, words): one row a chunk, its filter as a map of the 32-bit words that aren't 0."""
    w = bloom_words(rows, bits, hashes)
    return w.groupBy("table_id", "col").agg(F.map_from_entries(F.collect_list(F.struct("word", "mask"))).alias("words"))


def holds(words: str, key: str, bits: int = BLOOM_BITS, hashes: int = len(BLOOM_A)):
    """Whether a packed filter may hold the key."""
    tests = [F.coalesce(F.try_element_at(F.col(words), F.floor(bit / 32).cast("bigint")), F.lit(0).cast("bigint")).bitwiseAND(_one(bit, 32)) != 0 for bit in bit_list(key, bits, hashes)]
    return reduce(lambda a, b: a & b, tests)


def bloom_hits(packed: DataFrame, probes: DataFrame, pairs: DataFrame, bits: int = BLOOM_BITS, hashes: int = len(BLOOM_A), small: bool = False) -> DataFrame:
    """(table_id, i, j, hits): keys of chunk j that the filter of chunk i lets pass, for the pairs that
    are still in question. One probe a key and pair, in the JVM.

    packed: bloom_packed; probes: table_id, col, key; pairs: table_id, i, j. small: the pairs' filters
    are few enough to be broadcast, BROADCAST_CHUNKS.
    """
    asked = pairs.select("table_id", "i", "j").join(packed.select("table_id", F.col("col").alias("i"), "words"), ["table_id", "i"])
    met = probes.select("table_id", F.col("col").alias("j"), "key").join(F.broadcast(asked) if small else asked, ["table_id", "j"])
    return met.where(holds("words", "key", bits, hashes)).groupBy("table_id", "i", "j").agg(F.count("*").alias("hits"))


def exact_pairs(d: DataFrame) -> DataFrame:
    """(table_id, i, j, dup): keys that chunks i < j of deltas share.

    A key's intervals stand in one row, whose pairs are counted before they move: what is shuffled is one
    row for each pair of chunks and partition, however hot a key is.
    """
    touched = d.groupBy("table_id", "key").agg(F.array_sort(F.collect_list("col")).alias("cols")).where("size(cols) > 1")
    first = touched.select("table_id", F.posexplode("cols").alias("at", "i"), "cols")
    return first.select("table_id", "i", F.explode(F.expr("slice(cols, at + 2, size(cols))")).alias("j")).groupBy("table_id", "i", "j").agg(F.count("*").alias("dup"))


def candidate_pairs(live: DataFrame, chunk: DataFrame, cfg: GridConfig) -> DataFrame:
    """(table_id, col, n, n_new) of live chunks that the new chunk may be worth comparing with."""
    meta = live.groupBy("table_id", "col").agg(F.count("*").alias("n"), F.min("key").alias("lo"), F.max("key").alias("hi"))
    new = chunk.groupBy("table_id").agg(F.count("*").alias("n_new"), F.min("key").alias("new_lo"), F.max("key").alias("new_hi"))
    pairs = meta.join(F.broadcast(new), "table_id")
    if "range" in cfg.stages:
        pairs = pairs.where("lo <= new_hi AND new_lo <= hi")
    return pairs.select("table_id", "col", "n", "n_new")


def _base(cfg: GridConfig):
    return F.col("n_new") if cfg.ratio_base == "new" else F.col("n")


def bloom_gate(live: DataFrame, chunk: DataFrame, pairs: DataFrame, cfg: GridConfig) -> DataFrame:
    """Those pairs whose hit ratio is above the threshold."""
    far = F.lit(1 << 60).cast("bigint")
    asked = pairs.select("table_id", F.col("col").alias("i"), far.alias("j"))
    packed = bloom_packed(live.join(F.broadcast(pairs.select("table_id", "col")), ["table_id", "col"], "left_semi").select("table_id", "col", "key"), cfg.bloom_bits, cfg.bloom_hashes)
    hits = bloom_hits(packed, chunk.select("table_id", far.alias("col"), "key"), asked, cfg.bloom_bits, cfg.bloom_hashes, small=True)
    found = pairs.join(hits.select("table_id", F.col("i").alias("col"), "hits"), ["table_id", "col"])
    return found.where(F.col("hits") * 10000 > F.lit(cfg.bloom_bp) * _base(cfg)).drop("hits")


def duplicates(live: DataFrame, chunk: DataFrame, pairs: DataFrame) -> DataFrame:
    """The pairs with dup: how many keys of the new chunk the live chunk holds."""
    dup = live.join(chunk.select("table_id", "key"), ["table_id", "key"]).groupBy("table_id", "col").agg(F.count("*").alias("dup"))
    return pairs.join(dup, ["table_id", "col"], "left").withColumn("dup", F.coalesce("dup", F.lit(0)))


def worth(cfg: GridConfig):
    """Whether a pair with dup is extracted: above the threshold, or not empty where there is no exact stage."""
    least = F.lit(cfg.exact_bp) * _base(cfg) if "exact" in cfg.stages else F.lit(0)
    return F.col("dup") * 10000 > least


def exact_gate(live: DataFrame, chunk: DataFrame, pairs: DataFrame, cfg: GridConfig) -> DataFrame:
    """Those pairs whose ratio of shared keys is above the threshold, or positive where there is no exact stage."""
    return duplicates(live, chunk, pairs).where(worth(cfg))


def suggest_r(sizes: DataFrame, min_keys: int) -> DataFrame:
    """R in basis points at which an extraction moves at least min_keys keys of an interval."""
    return sizes.select("table_id", "col", "n", F.expr(f"({int(min_keys)} * 10000) div n").alias("r_bp"))
