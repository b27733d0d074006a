"""Three representations of a graph, conversions between them, and their sizes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def adjacency(edges: DataFrame) -> DataFrame:
    """Adjacency arrays: src, deg, nbrs (dst, w) in order of dst."""
    return edges.groupBy("src").agg(F.sort_array(F.collect_list(F.struct("dst", "w"))).alias("nbrs")).select("src", F.size("nbrs").alias("deg"), "nbrs")


def matrix(edges: DataFrame, n: int) -> DataFrame:
    """Adjacency matrix: src, cells (array of n costs, null without an edge); dense ids."""
    m = edges.groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst", "w"))).alias("m"))
    return m.select("src", F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda j: F.element_at("m", j.cast("long"))).alias("cells"))


def edge_rows(edges: DataFrame, shuffle_seed: int = 1) -> DataFrame:
    """Adjacency list: one row an edge, in an order that has nothing to do with the graph."""
    return edges.select("src", "dst", "w").sortWithinPartitions(F.xxhash64(F.lit(shuffle_seed), "src", "dst"))


def from_adjacency(adj: DataFrame) -> DataFrame:
    return adj.select("src", F.inline("nbrs"))


def from_matrix(rows: DataFrame) -> DataFrame:
    return rows.select("src", F.posexplode("cells").alias("dst", "w")).filter("w IS NOT NULL").select("src", F.col("dst").cast("long").alias("dst"), "w")


def offsets(edges: DataFrame, parts: int = 64) -> DataFrame:
    """Two passes where degrees are unknown: degrees, and where each vertex's array begins."""
    deg = edges.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    bound = deg.agg(F.max("src").alias("top"))
    dealt = deg.crossJoin(F.broadcast(bound)).withColumn("part", F.floor(F.col("src") * parts / (F.col("top") + 1)).cast("int"))  # one row
    before = dealt.groupBy("part").agg(F.sum("deg").alias("s")).withColumn("before", F.sum("s").over(Window.orderBy("part")) - F.col("s")).select("part", "before")
    own = F.sum("deg").over(Window.partitionBy("part").orderBy("src")) - F.col("deg")
    return dealt.withColumn("own", own).join(F.broadcast(before), "part").select("src", "deg", (F.col("own") + F.col("before")).alias("offset"))


def sizes(edges: DataFrame, n: int) -> DataFrame:
    """Words that each representation takes: N^2; 3 for a list node; N offsets and 2 for an array element."""
    e = edges.agg(F.count(F.lit(1)).alias("e"))
    row = lambda name, words: e.select(F.lit(name).alias("representation"), words.cast("long").alias("words"))
    return row("matrix", F.lit(n * n)).unionByName(row("list", F.lit(n) + 3 * F.col("e"))).unionByName(row("array", F.lit(n + 1) + 2 * F.col("e")))
