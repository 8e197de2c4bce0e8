"""The corpus pipeline: five stages over the documents table, each written as Parquet and read again.

Every stage takes (spark, docs, sf_dir), works on all rows of docs and returns the columns of
documents, but for the last, which returns packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from chunkgrid.llm import jaccard, mixing, packing, passages, quality
from chunkgrid.llm.store import fresh_path


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go."""
    trees = quality.fit_on_documents(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.kept_documents(docs, trees)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the document with the smallest id stays."""
    return jaccard.representatives(docs, jaccard.near_duplicates(docs))


def repeated_passages_cut(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that an earlier document holds go; so does a document of which no word is left."""
    return passages.without_passages(docs, passages.shared_passages(docs))


def sources_mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each time that the mix takes words of a document, with those words."""
    return mixing.mixed_documents(docs, mixing.mix(docs))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token windows."""
    from chunkgrid import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("quality_rules", good_quality),
    ("jaccard_join", one_of_each_group),
    ("substring_dedup", repeated_passages_cut),
    ("source_mixing", sources_mixed),
    ("packing", packed),
]

#: SQL can't express the trees, the tokenizer and the packing; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        path = fresh_path(spark, name)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return STAGES[-1][1](spark, docs, sf_dir)
