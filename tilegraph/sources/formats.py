"""Edge lists in files: read in a format with a fixed schema, write clustered."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "src long, dst long, w long"


def read_edges(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """parquet, orc, csv or json; text holds "src dst w" lines. Bad rows of csv, json and text are left out."""
    if kind == "text":
        parts = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).filter(F.size(parts) == 3)
        return rows.select(*(F.expr(f"try_cast(split(trim(value), '\\\\s+')[{k}] AS BIGINT)").alias(c) for k, c in enumerate(("src", "dst", "w")))).dropna()
    reader = spark.read.schema(SCHEMA)
    if kind in ("csv", "json"):
        reader = reader.option("mode", "DROPMALFORMED")
    return reader.format(kind).load(path)


def write_edges(edges: DataFrame, path: str, kind: str = "parquet", parts: int | None = None) -> None:
    """Edges in ranges of src, sorted inside, so that readers of a range skip files."""
    rows = edges.select("src", "dst", "w")
    dealt = rows.repartitionByRange(parts, "src") if parts else rows.repartitionByRange("src")
    dealt.sortWithinPartitions("src", "dst").write.mode("overwrite").format(kind).save(path)
