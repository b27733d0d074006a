"""Edges in one form: src, dst, w (all BIGINT, one row a pair, no loops), and what is asked of any graph."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilegraph.session import drop, materialise


def require(df: DataFrame, *columns: str) -> DataFrame:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; there are {df.columns}")
    return df


def normalise(edges: DataFrame, directed: bool = True) -> DataFrame:
    """Cheapest of parallel edges, no loops, no nulls; undirected: src < dst."""
    e = require(edges, "src", "dst", "w").select(F.col("src").cast("long"), F.col("dst").cast("long"), F.col("w").cast("long")).dropna().filter("src <> dst")
    if not directed:
        e = e.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "w")
    return e.groupBy("src", "dst").agg(F.min("w").alias("w"))


def both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "w").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct()


def numbered(df: DataFrame, order: list[str], name: str, parts: int | None = None) -> DataFrame:
    """Adds name: a row's place from 0 in the order of `order`, a total one.

    Sorted ranges of the whole order, so that equal first columns don't meet in one task; places inside the ranges, and the ranges' counts before.
    """
    n = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    held = df if getattr(df, "_scratch_path", None) else materialise(df, "rows")  # ranges are drawn from a first reading
    dealt = materialise(held.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()), "ranges")
    if held is not df:
        drop(held)
    part, own = F.shiftright("_at", 33), F.col("_at").bitwiseAND((1 << 33) - 1)
    before = dealt.groupBy(part.alias("_part")).count().withColumn("_before", F.sum("count").over(Window.orderBy("_part")) - F.col("count")).drop("count")  # a row for each range
    return dealt.withColumn("_part", part).join(F.broadcast(before), "_part").withColumn(name, own + F.col("_before")).drop("_at", "_before", "_part")


def compact_ids(ids: DataFrame, parts: int | None = None) -> DataFrame:
    """id -> idx, dense from 0 in order of id."""
    return numbered(ids.select("id"), ["id"], "idx", parts).select("id", F.col("idx").cast("int").alias("idx"))


def compact_names(names: DataFrame, column: str = "href") -> DataFrame:
    """column -> idx, dense from 0 in no promised order: places inside the partitions, and the partitions' counts before."""
    dealt = names.select(column).distinct().withColumn("part", F.pmod(F.xxhash64(column), F.lit(64)))
    before = dealt.groupBy("part").count().withColumn("before", F.sum("count").over(Window.orderBy("part")) - F.col("count")).drop("count")  # 64 rows
    own = F.row_number().over(Window.partitionBy("part").orderBy(column)) - 1
    return dealt.withColumn("own", own).join(F.broadcast(before), "part").select(column, (F.col("own") + F.col("before")).alias("idx"))


def density_ppm(edges: DataFrame, kind: str = "directed") -> DataFrame:
    """Vertices, edges and density in millionths; bipartite: of edges l, r."""
    if kind == "bipartite":
        n = edges.agg(F.count_distinct("l").alias("nl"), F.count_distinct("r").alias("nr"), F.count(F.lit(1)).alias("e"))
        return n.select((F.col("nl") + F.col("nr")).alias("n"), "e", F.floor(F.col("e") * 1_000_000 / (F.col("nl") * F.col("nr"))).cast("long").alias("density_ppm"))
    n = vertices(edges).agg(F.count(F.lit(1)).alias("n"))
    e = edges.agg(F.count(F.lit(1)).alias("e"))
    possible = F.col("n") * (F.col("n") - 1)
    if kind == "undirected":
        possible = possible / 2
    return n.crossJoin(e).select("n", "e", F.floor(F.col("e") * 1_000_000 / possible).cast("long").alias("density_ppm"))


def rank_edges(edges: DataFrame) -> DataFrame:
    """A total order of undirected edges, from 1: weight, smaller end, larger end."""
    placed = numbered(edges.select("src", "dst", "w"), ["w", "src", "dst"], "rank")
    return placed.withColumn("rank", (F.col("rank") + 1).cast("long"))


def tiles_of(df: DataFrame, lead: str, tiles: int, name: str) -> DataFrame:
    """Adds name: 1..tiles, equal shares of the rows in order of lead, the first ones a row larger."""
    placed = numbered(df, [lead], "_place")
    n = df.count()
    small, more = n // tiles, n % tiles
    wide = F.floor(F.col("_place") / (small + 1))
    rest = more + F.floor((F.col("_place") - more * (small + 1)) / max(small, 1))
    return placed.withColumn(name, (F.when(F.col("_place") < more * (small + 1), wide).otherwise(rest) + 1).cast("int")).drop("_place")


def for_one_task(edges: DataFrame, most: int = 50_000_000) -> DataFrame:
    """The edges, if one task can hold them; else an error that says so."""
    if edges.count() > most:
        raise ValueError(f"more than {most} edges are too many for one task: use a method that works by rounds")
    return edges


def same(a: DataFrame, b: DataFrame) -> bool:
    """Whether two tables hold the same rows, each as often."""
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
