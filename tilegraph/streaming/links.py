"""Streams of link costs: the newest cost of each link, windows with late rows, routes for each micro-batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph.graph import normalise
from tilegraph.paths.paths import single_source

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def source(spark: SparkSession, folder: str) -> DataFrame:
    """Event files of a folder as a stream."""
    return spark.readStream.schema(EVENTS).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def links(events: DataFrame, vertices: int) -> DataFrame:
    """A link from each event: user to the vertex that its id names, with its value in cents."""
    return events.select("ts", "event_id", F.col("user_id").alias("src"), F.pmod("event_id", F.lit(vertices)).alias("dst"), F.floor(F.col("value") * 100 + 0.5).cast("long").alias("w"))


def windowed(events: DataFrame, late: str = "10 minutes", size: str = "6 hours", slide: str | None = None) -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "2 hours", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def once(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def run(out: DataFrame, folder: str, checkpoint: str):
    """Writes a stream's rows to files until all input is read; the ended query."""
    query = out.writeStream.outputMode("append").format("parquet").option("path", folder).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def dropped(query) -> int:
    """Rows of an ended query that came behind its watermark."""
    return sum(s["numRowsDroppedByWatermark"] for p in query.recentProgress for s in p["stateOperators"])


def newest(stream: DataFrame) -> DataFrame:
    """The newest cost of each link; complete output."""
    return stream.groupBy("src", "dst").agg(F.max_by("w", F.struct("ts", "event_id")).alias("w"))


def latest(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """The newest cost of each link whenever it changes, from state of our own: the links of a vertex as arrays, one (dst, ts, event_id, w) a link.

    The state's key is the vertex, not the link, so that a call handles all its new events.
    """

    def step(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        parts = [np.array(state.get, dtype=np.int64).reshape(4, -1)] if state.exists else []
        old = parts[0].shape[1] if parts else 0
        for batch in batches:
            at = batch["ts"].to_numpy("datetime64[ns]").astype(np.int64)
            parts.append(np.stack([batch["dst"].to_numpy(np.int64), at, batch["event_id"].to_numpy(np.int64), batch["w"].to_numpy(np.int64)]))
        rows = np.concatenate(parts, axis=1)
        new = np.unique(rows[0, old:])
        rows = rows[:, np.lexsort(rows[2::-1])]
        rows = rows[:, np.append(rows[0, 1:] != rows[0, :-1], True)]  # the last of each dst
        state.update(tuple(x.tolist() for x in rows))
        told = rows[:, np.isin(rows[0], new)]
        yield pd.DataFrame({"src": key[0], "dst": told[0], "at": told[1], "event_id": told[2], "w": told[3]})

    watched, arrays = stream.withWatermark("ts", late), "dst array<long>, at array<long>, event_id array<long>, w array<long>"
    return watched.groupBy("src").applyInPandasWithState(step, "src long, dst long, at long, event_id long, w long", arrays, "update", "NoTimeout")


def last_of(rows: DataFrame) -> DataFrame:
    """Of the updates that latest() gave, the last for each link."""
    return rows.groupBy("src", "dst").agg(F.max_by("w", F.struct("at", "event_id")).alias("w"))


def paired(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Events of one user less than ten minutes apart: a stream joined to itself on an interval, state bounded by the watermark."""
    a = events.withWatermark("ts", late).select(F.col("user_id"), F.col("event_id").alias("a"), F.col("ts").alias("ts_a"))
    b = events.withWatermark("ts", late).select(F.col("user_id").alias("user_b"), F.col("event_id").alias("b"), F.col("ts").alias("ts_b"))
    near = (F.col("user_id") == F.col("user_b")) & (F.col("ts_b") > F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr("INTERVAL 10 MINUTES"))
    return a.join(b, near).select("user_id", "a", "b")


def routes(stream: DataFrame, root: int, sink: Callable[[DataFrame, int], None], checkpoint: str):
    """After each exchange of link states: all distances from root over the newest costs."""

    def step(batch: DataFrame, epoch: int) -> None:
        if not batch.isEmpty():
            sink(single_source(normalise(batch), root), epoch)

    return newest(stream).writeStream.outputMode("complete").option("checkpointLocation", checkpoint).foreachBatch(step).trigger(availableNow=True).start()
