"""Registered queries of the text operators, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from tilegraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph.llm import fingerprints, language_id, licenses, line_templates, near_dedup, packing, quality_ranker, quality_rules, sentencepiece_scan, warc
from tilegraph.llm.common import new_path, table
from tilegraph.llm.oracles import oracle_sql as oracle_sql


def op1_quality_ranker(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_ranker.score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), ["doc_id"])


def op2_warc_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = new_path(spark, "warc")
    warc.write_archives(table(spark, sf_dir, "pages"), path)
    return warc.read_archives(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op3_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(table(spark, sf_dir, "documents"))


def op4_line_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_templates.without_recurring(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return done.select("doc_id", F.col("_lines").alias("n_lines"), F.col("_dropped").alias("n_dropped"), "text")


def op5_sentencepiece_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentencepiece_scan.encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op7_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.with_neighbours(table(spark, sf_dir, "documents"))


def op8_license_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"), ["doc_id"])


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(language_id.of_documents(table(spark, sf_dir, "documents")), ["doc_id"])


def language_of_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw web pages: their text by the model of the documents, fused with markup, address suffix and host."""
    pages = language_id.of_pages(table(spark, sf_dir, "pages"))
    return language_id.identify(pages, ["page_id"], language_id.of_documents(table(spark, sf_dir, "documents")))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(table(spark, sf_dir, "documents"), ["doc_id"])


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_quality_ranker": op1_quality_ranker,
        "op2_warc_segments": op2_warc_segments,
        "op3_near_dedup": op3_near_dedup,
        "op4_line_templates": op4_line_templates,
        "op5_sentencepiece_scan": op5_sentencepiece_scan,
        "op6_packing": op6_packing,
        "op7_fingerprints": op7_fingerprints,
        "op8_license_index": op8_license_index,
        "op9_language_id": op9_language_id,
        "op10_quality_rules": op10_quality_rules,
        "language_of_pages": language_of_pages,
    }
