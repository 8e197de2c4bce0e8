"""Access logs: which keys of which embedding table each iteration has looked up.

A log has table_id, iteration, key, val and ord, the order of touches within an iteration.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.sources.tables import table

EVENT_FEATURES = ("user", "user_x_k", "valbucket", "drift", "vec")
MONTH_FEATURES = ("part", "supp", "order", "cust")
EVERY = 10  # iterations of an interval


def batch_size(spark: SparkSession, sf_dir: str) -> int:
    """Events of one iteration: 16 for 10,000 events, in proportion."""
    return max(1, table(spark, sf_dir, "events").count() // 625)


def _event_key(feature: str, spark: SparkSession, sf_dir: str, batch: int):
    if feature == "user":
        return F.col("user_id")
    if feature == "user_x_k":
        return F.col("user_id") * 100 + F.get_json_object("props", "$.k").cast("bigint")
    if feature == "valbucket":
        return F.floor("value").cast("bigint")
    if feature == "drift":
        return F.expr(f"event_id div {20 * batch}") * 50 + F.col("user_id") % 50
    if feature == "vec":
        return F.col("user_id") % table(spark, sf_dir, "embeddings").count()
    raise KeyError(feature)


def events_log(spark: SparkSession, sf_dir: str, features=("user",), batch: int | None = None) -> DataFrame:
    """One table_id for each feature; the log is scanned once however many there are."""
    batch = batch or batch_size(spark, sf_dir)
    pairs = F.array(*[F.struct(F.lit(f).alias("table_id"), _event_key(f, spark, sf_dir, batch).alias("key")) for f in features])
    rows = table(spark, sf_dir, "events").select(
        F.expr(f"event_id div {batch}").alias("iteration"), F.explode(pairs).alias("touch"), F.round(F.col("value") * 100).cast("bigint").alias("val"), F.col("event_id").alias("ord"))
    return rows.select("touch.table_id", "iteration", "touch.key", "val", "ord")


def months_log(spark: SparkSession, sf_dir: str, features=("part",)) -> DataFrame:
    """Line items by month of shipping; an iteration is a month and values add up."""
    lines = table(spark, sf_dir, "lineitem")
    keys = {"part": "l_partkey", "supp": "l_suppkey", "order": "l_orderkey", "cust": "o_custkey"}
    if "cust" in features:
        lines = lines.join(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"), "left")
    pairs = F.array(*[F.struct(F.lit(f).alias("table_id"), F.col(keys[f]).alias("key")) for f in features])
    month = (F.year("l_shipdate") - 1995) * 12 + F.month("l_shipdate") - 1
    rows = lines.select(month.cast("bigint").alias("iteration"), F.explode(pairs).alias("touch"), F.round("l_quantity").cast("bigint").alias("val"))
    return rows.select("touch.table_id", "iteration", "touch.key", "val", F.lit(None).cast("bigint").alias("ord")).where("key IS NOT NULL")


def tokens_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A feature of many values: hashed words of documents; an iteration is 50 documents."""
    words = F.explode(F.array_distinct(F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda w: w != "")))
    rows = table(spark, sf_dir, "documents").select(F.expr("doc_id div 50").alias("iteration"), words.alias("word"), "doc_id")
    key = F.conv(F.substring(F.md5("word"), 1, 8), 16, 10).cast("bigint") % 5000
    return rows.select(F.lit("doc_token").alias("table_id"), "iteration", key.alias("key"), F.lit(1).cast("bigint").alias("val"), F.col("doc_id").alias("ord"))
