"""Helpers that the text operators share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are separated by ASCII white space.
SPACE = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"
#: Most bytes of values that a join broadcasts.
BROADCAST_BYTES = 24 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    """The folder that all executors share; a local one only in a session that has no other machine."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return (found or f"file://{tempfile.gettempdir()}/tilegraph").rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{scratch_dir(spark)}/tilegraph/{tag}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write the rows to the shared folder and read them: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = new_path(spark, tag)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def drop(df: DataFrame) -> None:
    """Delete what materialise() wrote; the rows must not be needed any more."""
    delete(df.sparkSession, getattr(df, "_scratch_path", None))


def delete(spark: SparkSession, path: str | None) -> None:
    if path:
        jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
        jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)


def width_of(df: DataFrame) -> Column:
    """About how many bytes a row's values take."""
    width = F.lit(0).cast("long")
    for name, kind in df.dtypes:
        if kind in ("string", "binary"):
            width = width + F.coalesce(F.octet_length(name), F.lit(0)) + 16
        elif kind.startswith("array"):
            width = width + 8 * F.greatest(F.size(name), F.lit(0)) + 16
        else:
            width = width + 16
    return width


def join_bounded(left: DataFrame, right: DataFrame, on: list[str], how: str, most: int = BROADCAST_BYTES) -> DataFrame:
    """Broadcast the right side if its values take at most so many bytes (summed first), else a shuffled join.

    The right side must be cheap to read, such as a materialised table; arrays are of numbers or of short strings.
    """
    held = right.agg(F.sum(width_of(right))).first()[0] or 0
    return left.join(F.broadcast(right) if held <= most else right, on, how)


def components(links: DataFrame) -> DataFrame:
    """Rows (cid, label): label is the smallest id that the links reach. Ids without links have no row.

    Each round takes the smallest label of all neighbours, and then the label of that label.
    """
    both = materialise(links.select(F.col("a").alias("u"), F.col("b").alias("v")).union(links.select("b", "a")).distinct(), "links")
    labels = materialise(both.groupBy("u").agg(F.least("u", F.min("v")).alias("label")), "labels")
    while True:
        near = both.join(labels.select(F.col("u").alias("v"), F.col("label").alias("theirs")), "v").groupBy("u").agg(F.min("theirs").alias("theirs"))
        step = labels.join(near, "u").select("u", F.col("label").alias("was"), F.least("label", "theirs").alias("label"))
        jump = step.join(labels.select(F.col("u").alias("label"), F.col("label").alias("further")), "label", "left")
        new = materialise(jump.select("u", "was", F.least("label", "further").alias("label")), "labels")
        changed = not new.filter("label < was").isEmpty()
        drop(labels)
        labels = new
        if not changed:
            drop(both)
            return labels.select(F.col("u").alias("cid"), "label")


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def words_of(text: Column) -> Column:
    """Words of a text, in order; an empty array without any."""
    return F.array_remove(F.split(text, SPACE), "")


def length_of_class(text: Column, others: str) -> Column:
    """Characters that are left when runs of the class `others` are removed."""
    return F.length(F.regexp_replace(text, others, "")).cast("long")


def arrow_batches(spark: SparkSession) -> None:
    """Long texts: the Arrow batches are bounded by bytes, and by rows in case."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")
