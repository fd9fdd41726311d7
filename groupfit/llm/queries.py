"""The thin queries over the given tables, and the SQL that gives the same rows where SQL can."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import bpe, chat, dedup, jaccard, packing, page_text, quality, token_files, urls, warc


def vocabulary(name: str) -> str:
    """The place of a public vocabulary file."""
    from groupfit import _tokenizer_assets

    return _tokenizer_assets.path(name)


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op1_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(read(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup.exact_duplicates(read(spark, sf_dir, "documents")).drop("row")


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from groupfit import _tokenizer_assets

    return bpe.encode_digests(read(spark, sf_dir, "documents"), vocabulary("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(read(spark, sf_dir, "documents"))


def op5_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.digest_chats(chat.with_extra(read(spark, sf_dir, "conversations")))


def op6_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge_urls(read(spark, sf_dir, "pages"))


def op7_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.link_documents(read(spark, sf_dir, "documents"))


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from groupfit import _tokenizer_assets

    return token_files.read_tokens(token_files.write_tokens(read(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"), _tokenizer_assets.PATTERN))


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.read_archives(warc.write_archives(read(spark, sf_dir, "pages")))


def op10_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return page_text.extract(read(spark, sf_dir, "pages"))


QUERIES = {f.__name__: f for f in (op1_best_fit_packing, op2_exact_dedup, op3_byte_bpe, op4_quality_rules, op5_chat_formatting, op6_url_filters, op7_ngram_jaccard, op8_token_files, op9_warc, op10_html_extraction)}
ORACLES = {"op2_exact_dedup": dedup.ORACLE, "op4_quality_rules": quality.ORACLE, "op5_chat_formatting": chat.ORACLE, "op6_url_filters": urls.ORACLE}
