"""The corpus pipeline: quality rules, exact duplicates, near duplicates, packing. Each stage works on what its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from groupfit.llm import dedup, jaccard, packing, quality
from groupfit.llm.common import write_table
from groupfit.llm.queries import vocabulary

#: Near duplicates of the pipeline: five words to a shingle, similarity 0.8 or more.
NEAR = jaccard.Likeness(width=5, percent=80)


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no quality rule rejects."""
    return quality.keep_good(docs)


def distinct_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One of each group of exact copies."""
    return dedup.drop_exact_duplicates(docs)


def unlike_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return jaccard.keep_one_each(docs, NEAR)


def packed_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in sequences of 4,096 tokens."""
    return packing.pack_documents(docs, vocabulary("word_bpe_49k.json"))


STAGES = [("quality rules", good_documents), ("exact dedup", distinct_documents), ("n-gram Jaccard join", unlike_documents), ("best-fit packing", packed_pieces)]

#: SQL has no tokenizer; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = write_table(docs, name.replace(" ", "-"))
    return docs
