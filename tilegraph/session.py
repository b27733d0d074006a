"""Tables in the shared folder, for loops whose lineage must be cut."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def scratch_dir(spark: SparkSession) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return (found or f"file://{tempfile.gettempdir()}/tilegraph").rstrip("/")


def materialise(df: DataFrame, tag: str = "t") -> DataFrame:
    """Write and reread: every executor sees the rows, and a lost one takes none with it."""
    path = f"{scratch_dir(df.sparkSession)}/tilegraph/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def drop(df: DataFrame) -> None:
    path = getattr(df, "_scratch_path", None)
    if path:
        jpath = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
        jpath.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(jpath, True)
