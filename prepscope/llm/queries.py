"""The registered queries of the corpus operators, with production parameters, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, langid, lines, packing, simhash, topk, toxicity, urls, warc, winnow
from .common import crc_remainder, table


def op1_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.exact_top_k(table(spark, sf_dir, "embeddings"), F.col("id") % 20 == 0, k=20)


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op3_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return winnow.edit_check(table(spark, sf_dir, "documents"))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = langid.fit(docs, crc_remainder("doc_id", 4) != 2)
    return langid.label(docs, model).select("doc_id", (crc_remainder("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score")


def op5_best_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    from prepscope import _tokenizer_assets

    return packing.pack_encoded(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"), crc_remainder("id", 3) != 1)
    scored = toxicity.score(docs, model)
    return scored.select("doc_id", (crc_remainder("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= toxicity.THRESHOLD).cast("int").alias("predicted"))


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from prepscope import _tokenizer_assets

    return bpe.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    chunks = warc.write_archives(table(spark, sf_dir, "pages"), least=0)
    return warc.read_archives(chunks).drop("url")


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(table(spark, sf_dir, "pages"))


def op10_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_exact_top_k, op2_line_dedup, op3_winnowing, op4_language_id, op5_best_fit, op6_toxicity, op7_byte_bpe, op8_warc, op9_url_filter, op10_simhash)}


def oracle_sql() -> dict[str, str]:
    return {"op1_exact_top_k": topk.ORACLE, "op2_line_dedup": lines.ORACLE, "op8_warc": warc.ORACLE, "op9_url_filter": urls.oracle()}
