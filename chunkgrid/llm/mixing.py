"""Mixing sources to target weights by a low-discrepancy schedule of equal blocks of words.

The documents of a source, shuffled by a hash of their id, form a stream of words that is read
round and round. Point i of the golden-ratio sequence, mapped through the cumulative targets, names
the source of slot i; the slot's rank among those of its source names the block of the stream that
it takes. A source's last block ends where its target does.
"""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from math import ceil, isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chunkgrid.llm import bytetext
from chunkgrid.llm.store import cut, lean, small, spare

BLOCK_WORDS = 1024
WEIGHTS = (5, 2, 1)
GROWTH = 1.5  # words of the mix, over words of all sources
REPEAT = 2  # a target stops at so many times its source
#: One row for each source comes to the driver; a guard against a column that is no source.
MAX_SOURCES = 1_000_000
SLOTS_A_CHUNK = 1 << 16
#: Documents of a bucket of the shuffled order: at least so many, and the root of their number, so that neither buckets nor their list grow large.
DOCS_A_BUCKET = 1024
GOLDEN = (5**0.5 - 1) / 2


def row_hash(docs: DataFrame):
    """Hash of all columns of a row, nulls and empty values apart."""
    parts = []
    for f in docs.schema.fields:
        c = docs[f"`{f.name}`"]
        parts += [c.isNull(), F.to_json(F.struct(c)) if "map<" in f.dataType.simpleString() else c]
    return F.xxhash64(*parts)


def word_counts(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """(doc_id, source, size, row): words of each whole text, and the row's hash."""
    kind = docs.schema[doc_id].dataType.simpleString()
    row = spare(docs, "_row")

    def count(batches):
        for batch in batches:
            data, offsets = bytetext.raw(batch.column(1))
            sizes = [np.diff(bytetext.word_spans(part, at)[2]) for _, _, part, at in bytetext.chunks(data, offsets)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(np.concatenate([np.zeros(0, np.int64), *sizes]), pa.int64()), batch.column(3)], ["doc_id", "source", "size", "row"])

    return lean(docs).select(doc_id, text, source, row_hash(docs).alias(row)).mapInArrow(count, f"doc_id {kind}, source string, size bigint, row bigint")


def targets(sizes: list[int], growth: float = GROWTH, weights=WEIGHTS, repeat: float = REPEAT) -> list[float]:
    """Targets of sources in their order: shares by weight, capped, the excess shared again."""
    w = [weights[i % len(weights)] for i in range(len(sizes))]
    caps = [Fraction(repeat).limit_denominator(10**6) * s for s in sizes]
    left, out = Fraction(growth).limit_denominator(10**6) * sum(sizes), [Fraction(0)] * len(sizes)
    open_ = [i for i, s in enumerate(sizes) if s]
    while open_:
        unit = left / sum(w[i] for i in open_)
        full = [i for i in open_ if unit * w[i] > caps[i]]
        if not full:
            for i in open_:
                out[i] = unit * w[i]
            break
        for i in full:
            out[i] = caps[i]
            left -= caps[i]
        shut = set(full)
        open_ = [i for i in open_ if i not in shut]
    return [float(x) for x in out]


@dataclass
class Mix:
    documents: DataFrame  # doc_id, source, src, row, size, source_size, target, start: place in the source's stream
    schedule: DataFrame  # slot, src, rank
    pieces: DataFrame  # slot, src, rank, doc_id, row, start, size, epoch, first, last: words [first, last) of the document


def _slots(spark: SparkSession, need: list[int], shares: list[float]) -> DataFrame:
    """(slot, src, rank) with ranks 0..need-1 of every source."""
    edges = np.cumsum(np.array(shares)) / max(sum(shares), 1e-300)
    points = sum(need) + 8 * len(need)
    step, big = GOLDEN, (GOLDEN * (1 << 20)) % 1.0

    def name(batches):
        for batch in batches:
            i = batch.column(0).to_numpy(zero_copy_only=False) + 1
            x = ((i >> 20) * big + (i & ((1 << 20) - 1)) * step) % 1.0
            src = np.minimum(np.searchsorted(edges, x, "right"), len(edges) - 1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(src, pa.int64())], ["slot", "src"])

    drawn = spark.range(0, points, 1, max(1, points // SLOTS_A_CHUNK)).toDF("slot").mapInArrow(name, "slot bigint, src bigint")
    drawn = drawn.withColumn("chunk", F.expr(f"slot div {SLOTS_A_CHUNK}"))
    counts = drawn.groupBy("src", "chunk").agg(F.count("*").alias("n"))
    before = Window.partitionBy("src").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select("src", "chunk", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"), "n")
    inner = Window.partitionBy("src", "chunk").orderBy("slot")
    ranked = drawn.select("slot", "src", "chunk", (F.row_number().over(inner) - 1).alias("k")).join(counts.drop("n"), ["src", "chunk"])
    ranked = ranked.select("slot", "src", (F.col("base") + F.col("k")).alias("rank"))
    wanted = small(spark, [(i, n) for i, n in enumerate(need)], "src bigint, need bigint")
    ranked = ranked.join(F.broadcast(wanted), "src").where("rank < need").select("slot", "src", "rank")
    # a source that the points have met too seldom gets its last slots after them
    have = counts.groupBy("src").agg(F.sum("n").alias("have"))
    late = wanted.join(have, "src", "left").withColumn("have", F.coalesce("have", F.lit(0))).where("have < need")
    late = late.select("src", F.explode(F.expr("sequence(have, need - 1)")).alias("rank"))
    late = late.select((F.lit(points) + F.col("rank") * len(need) + F.col("src")).alias("slot"), "src", "rank")
    return ranked.unionByName(late)


def mix(docs: DataFrame, growth: float = GROWTH, weights=WEIGHTS, repeat: float = REPEAT, block: int = BLOCK_WORDS, seed: int = 7) -> Mix:
    """Mixes docs (doc_id, text, source; other columns only tell rows apart).

    Sources stand in code point order, null last, and weigh ``weights``, repeating. A null text has
    no words; documents without words are never taken; rows with equal doc_id are separate
    documents of the stream. An empty table gives an empty mix.
    """
    spark = docs.sparkSession
    sized = cut(word_counts(docs), narrow=True)
    rows = sized.groupBy("source").agg(F.sum("size").alias("size"), F.count("*").alias("docs")).limit(MAX_SOURCES + 1).collect()
    if len(rows) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    rows.sort(key=lambda r: (r.source is None, (r.source or "").encode()))
    goal = targets([r.size for r in rows], growth, weights, repeat)
    take = [min(round(t), repeat * r.size) for t, r in zip(goal, rows, strict=True)]
    need = [ceil(t / block) for t in take]
    known = small(spark, [(i, r.source, r.size, goal[i], int(take[i])) for i, r in enumerate(rows)], "src bigint, source string, source_size bigint, target double, take bigint")
    total = sum(r.docs for r in rows)
    buckets = max(1, ceil(total / max(DOCS_A_BUCKET, isqrt(total))))

    placed = sized.join(F.broadcast(known), sized.source.eqNullSafe(known.source)).select("doc_id", "row", sized.source, "src", "size", "source_size", "target", "take", F.xxhash64(F.lit(seed), "doc_id").alias("h"))
    # rows without doc_id are spread by their hashes
    placed = placed.withColumn("h", F.when(F.col("doc_id").isNull(), F.xxhash64(F.lit(seed), "row")).otherwise(F.col("h")))
    placed = placed.withColumn("bucket", F.pmod("h", F.lit(buckets)))
    totals = placed.groupBy("src", "bucket").agg(F.sum("size").alias("n"))
    before = Window.partitionBy("src").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("src", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    inner = Window.partitionBy("src", "bucket").orderBy("h", "doc_id", "size", "row").rowsBetween(Window.unboundedPreceding, -1)
    placed = placed.withColumn("start", F.coalesce(F.sum("size").over(inner), F.lit(0))).join(totals, ["src", "bucket"])
    placed = placed.withColumn("start", F.col("base") + F.col("start")).drop("base", "bucket", "h")

    slots = _slots(spark, need, [float(t) for t in take]) if sum(take) else small(spark, [], "slot bigint, src bigint, rank bigint")
    turns = placed.where("size > 0").select("*", F.explode(F.sequence(F.lit(0), F.lit(max(0, ceil(repeat) - 1)))).alias("epoch"))
    turns = turns.withColumn("from", F.col("start") + F.col("epoch") * F.col("source_size"))
    turns = turns.withColumn("to", F.least(F.col("from") + F.col("size"), F.col("take"))).where("to > from")
    turns = turns.select("*", F.explode(F.expr(f"sequence(from div {block}, (to - 1) div {block})")).alias("rank"))
    met = turns.join(slots, ["src", "rank"])
    first = F.greatest(F.col("from"), F.col("rank") * block)
    last = F.least(F.col("to"), (F.col("rank") + 1) * block)
    pieces = met.select("slot", "src", "rank", "doc_id", "row", "start", "size", "epoch", (first - F.col("from")).alias("first"), (last - F.col("from")).alias("last"))
    return Mix(placed, slots, pieces)


def taken(m: Mix) -> DataFrame:
    """(doc_id, size, source_size, target, taken, first_slot), a row for each document; first_slot: where
    the schedule first reads it, null if it never does."""
    keys = ["doc_id", "src", "start", "size"]
    none = F.lit(None).cast("bigint")
    used = m.pieces.groupBy(*keys).agg(F.sum(F.col("last") - F.col("first")).alias("n"), F.min("slot").alias("slot"))
    every = m.documents.select(*keys, "source_size", "target", F.lit(0).cast("bigint").alias("n"), none.alias("slot"))
    both = every.unionByName(used.select(*keys, none.alias("source_size"), F.lit(None).cast("double").alias("target"), "n", "slot"))
    # documents without words share a place and are told apart by a count
    out = both.groupBy(*keys).agg(F.max("source_size").alias("source_size"), F.max("target").alias("target"), F.sum("n").alias("taken"), F.min("slot").alias("first_slot"), F.count("source_size").alias("copies"))
    out = out.select("*", F.explode(F.expr("sequence(1, copies)")).alias("copy"))
    return out.select("doc_id", "size", "source_size", "target", "taken", "first_slot")


def _heads(column: str):
    """Rows whose text is cut after as many words as the column says; null leaves it whole."""
    return lambda batches: (_head(batch, column) for batch in batches)


def _head(batch: pa.RecordBatch, column: str) -> pa.RecordBatch:
    data, offsets = bytetext.raw(batch.column("text"))
    texts, most = batch.column("text").to_pylist(), batch.column(column).to_pylist()
    for first, end, part, at in bytetext.chunks(data, offsets):
        _, ends, place = bytetext.word_spans(part, at)
        for t in range(first, end):
            if most[t] is not None:
                texts[t] = part[at[t - first] : ends[place[t - first] + most[t] - 1]].tobytes().decode("utf-8", "replace")
    i = batch.schema.get_field_index("text")
    return batch.set_column(i, "text", pa.array(texts, batch.column(i).type)).drop_columns([column])


def mixed_documents(docs: DataFrame, m: Mix) -> DataFrame:
    """The columns of docs, a row for each time a document is read, its text cut to the words taken.

    Rows stand in the order of the slots that first read them, within and across partitions, so what
    reads them in order meets the sources interleaved as the schedule has them. Documents that are never taken go. Every row is read by its own text, whether its doc_id repeats
    or is null: rows are told apart by a hash of all columns, and rows that are equal in all of them
    stand for each other. n_chars, if there, is set to the text's length. docs has to be what was mixed.
    """
    turns = m.pieces.groupBy("doc_id", "row", "src", "start", "epoch", "size").agg(F.max("last").alias("last"), F.min("slot").alias("slot"))
    key, most, row, own, slot = (spare(docs, n) for n in ("_id", "_words", "_taken_row", "_row", "_slot"))
    turns = turns.select(F.col("doc_id").alias(key), F.col("row").alias(row), F.when(F.col("last") < F.col("size"), F.col("last")).alias(most), F.col("slot").alias(slot))
    turns = cut(turns, narrow=True)
    whole = docs.withColumn(own, row_hash(docs))
    if not m.documents.groupBy("doc_id", "row").count().where("count > 1").isEmpty():
        whole = whole.dropDuplicates(["doc_id", own])
    match = whole["doc_id"].eqNullSafe(turns[key]) & (whole[own] == turns[row])
    met = lean(whole).join(turns, match).select(*docs.columns, most, slot)
    met = met.repartitionByRange(slot).sortWithinPartitions(slot, *[c for c in ("doc_id",) if c in docs.columns])
    out = met.select(*docs.columns, most).mapInArrow(_heads(most), docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def query(spark, sf_dir: str) -> DataFrame:
    return taken(mix(spark.read.parquet(f"{sf_dir}/documents.parquet")))
