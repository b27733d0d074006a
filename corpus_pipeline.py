"""Pipeline over documents: language, quality rules, line dedup, near-duplicates, packing.

Each stage takes (spark, docs, sf_dir) and works on all that the stage before kept. Documents
that a stage rejects go; line dedup changes texts, and a document whose every line recurs in
others goes; of each near-duplicate group one document stays; the last stage returns the pieces
of the packed sequences.

Language and quality verdicts belong to rows, not to ids: nulls and repeated ids in any column are judged like
other rows, and columns may have any names but those that begin with "_". Near-duplicates are told apart by
numbers of rows. Line dedup takes rows with one doc_id for one document and leaves those without
an id as they are. A null text is empty: language ID rejects it. Empty table: no rows.
"""

from __future__ import annotations

from tilegraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph.llm import language_id, line_templates, near_dedup, packing, quality_rules
from tilegraph.llm.common import drop, join_bounded, materialise

#: Stages run Python code whose results SQL can't express (language model, packing).
ORACLE_SQL = None


def _renamed(docs: DataFrame) -> dict[str, str]:
    return {c: f"_own{k}" for k, c in enumerate(docs.columns)}


def _kept(judged: DataFrame, names: dict[str, str]) -> DataFrame:
    return judged.filter("kept").select(*(F.col(own).alias(c) for c, own in names.items()))


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    names = _renamed(docs)
    rows = language_id.of_documents(docs, *(F.col(c).alias(own) for c, own in names.items()))
    return _kept(language_id.identify(rows, list(names.values())), names)


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    names = _renamed(docs)
    return _kept(quality_rules.judge(docs.select("text", "lang", *(F.col(c).alias(own) for c, own in names.items())), list(names.values())), names)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """n_chars follows the text."""
    done = line_templates.without_recurring(docs)
    gone = (F.col("_dropped") > 0) & (F.col("_dropped") >= F.col("_lines"))
    kept = done.filter(~gone)
    return kept.withColumn("n_chars", F.when(F.col("_dropped") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group the row with the smallest doc_id stays (null: only where no other is; of equal ones, the first written)."""
    rows = materialise(docs.withColumn("_row", F.monotonically_increasing_id()), "rows")
    groups = near_dedup.near_duplicates(rows.select(F.col("_row").alias("doc_id"), "text"))
    groups = materialise(groups.select(F.col("doc_id").alias("_row"), F.col("component_id").alias("_group")), "groups")
    several = groups.groupBy("_group").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("_group")
    members = groups.join(several, "_group").join(rows.select("_row", F.col("doc_id").alias("_id")), "_row")
    rank = F.struct(F.col("_id").isNull(), F.col("_id"), F.col("_row"))
    first = members.groupBy("_group").agg(F.min_by("_row", rank).alias("_first"))
    copies = materialise(members.join(first, "_group").filter("_row <> _first").select("_row"), "copies")
    drop(groups)
    return join_bounded(rows, copies, ["_row"], "left_anti").select(*docs.columns)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("language_id", language),
    ("quality_rules", rules),
    ("line_dedup", lines),
    ("near_dedup", near_duplicates),
    ("packing", sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
