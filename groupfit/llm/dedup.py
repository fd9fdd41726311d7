"""Exact duplicates: a tree merge of sorted digest runs, in DataFrame operations only."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import RUNS, WHITE, merge_runs, write_table


def digests(docs: DataFrame, text: str = "text", ident: str = "doc_id") -> DataFrame:
    """(doc_id, row, run, digest, check, longest): one narrow row per document, written once to the shared folder.

    ``digest`` is the SHA-256 of the text without white space, ``check`` its length and a second hash, by which every
    merge verifies that equal digests mean equal texts. ``row`` tells apart rows that repeat an identifier, ``run`` is the
    partition that read the row: its rows are sorted by digest, so each partition of the input leaves one sorted run.
    """
    flat = F.regexp_replace(F.coalesce(F.col(f"`{text}`"), F.lit("")), f"{WHITE}+", "")
    rows = docs.select(F.col(f"`{ident}`").alias("doc_id"), F.monotonically_increasing_id().alias("row"), F.pmod(F.spark_partition_id(), F.lit(RUNS)).alias("run"), flat.alias("flat"), F.char_length(F.coalesce(F.col(f"`{text}`"), F.lit(""))).alias("longest"))
    rows = rows.select("doc_id", "row", "run", F.unhex(F.sha2("flat", 256)).alias("digest"), F.struct(F.char_length("flat").alias("chars"), F.xxhash64("flat").alias("hash")).alias("check"), "longest")
    return write_table(rows.sortWithinPartitions("run", "digest", "check"), "digests")


def exact_duplicates(docs: DataFrame, text: str = "text", ident: str = "doc_id") -> DataFrame:
    """Per row of docs: doc_id, keep_id, group_size, kept, text_sha256, row.

    Texts are equal when they are so without white space; null counts as empty, and empty texts are one group. The row
    with the longest original text stays, then the smallest identifier (a null identifier comes last), then one of the
    repeated rows. Extra columns of docs are not read. An empty table gives an empty result.

    The sorted digest runs of the input's partitions meet in binomial rounds (see common.merge_runs); each merge keeps the
    best identifier of every digest whose length and second hash agree, so texts themselves never move.
    """
    best = F.struct((-F.col("longest")).alias("less"), F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("id"), F.col("row").alias("row"))
    merged = merge_runs(digests(docs, text, ident), ["digest", "check"], best)
    return merged.select("doc_id", F.col("best.id").alias("keep_id"), F.col("n").alias("group_size"), (F.col("row") == F.col("best.row")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"), "row")


def drop_exact_duplicates(docs: DataFrame, text: str = "text", ident: str = "doc_id") -> DataFrame:
    """The rows of docs that stay, with all their columns; the texts cross the network once, to meet their verdicts."""
    kept = exact_duplicates(docs, text, ident).where("kept").select(F.col("doc_id").alias("_kept_id"), F.unhex("text_sha256").alias("_kept_digest"))
    flat = F.regexp_replace(F.coalesce(F.col(f"`{text}`"), F.lit("")), f"{WHITE}+", "")
    near = docs.withColumn("_digest", F.unhex(F.sha2(flat, 256)))
    near = near.join(kept, F.col(f"`{ident}`").eqNullSafe(F.col("_kept_id")) & (F.col("_digest") == F.col("_kept_digest")), "left_semi")
    once = Window.partitionBy(F.col(f"`{ident}`"), "_digest").orderBy(F.char_length(F.col(f"`{text}`")).desc_nulls_last())
    return near.withColumn("_nth", F.row_number().over(once)).where("_nth = 1").select(*(F.col(f"`{c}`") for c in docs.columns))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, length(coalesce(text, '')) AS len,
         sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256
  FROM documents)
SELECT doc_id,
       first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY len DESC, doc_id) AS keep_id,
       count(*) OVER (PARTITION BY text_sha256) AS group_size,
       doc_id = first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY len DESC, doc_id) AS kept,
       text_sha256
FROM d
"""
