"""Seeded random graphs on spark.range; edges come from whole-number arithmetic, so they are the same on any engine."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PRIME = 2_147_483_647


def mixed(a: Column, k: Column, seed: int) -> Column:
    """A draw below PRIME from two numbers: squares modulo a prime; no product leaves 64 bits."""
    x = F.pmod(F.pmod(a, F.lit(PRIME)) * 48271 + F.pmod(k, F.lit(PRIME)) * 69621 + seed * 40692 + 12345, F.lit(PRIME))
    for more in (a, k, a):
        x = F.pmod(x * x + more, F.lit(PRIME))
    return x


def mixed_sql(a: str, k: str, seed: int) -> str:
    x = f"(({a} % {PRIME}) * 48271 + ({k} % {PRIME}) * 69621 + {seed * 40692 + 12345}) % {PRIME}"
    for more in (a, k, a):
        x = f"list_transform([({x})::BIGINT], lambda x: (x * x + {more}) % {PRIME})[1]"
    return x


def draw(a: int, k: np.ndarray, seed: int) -> np.ndarray:
    """mixed() of a number and an array of them."""
    x = (a % PRIME * 48271 + k % PRIME * 69621 + seed * 40692 + 12345) % PRIME
    for more in (a, k, a):
        x = (x * x + more) % PRIME
    return x


def draws_of(columns: int, density: float) -> int:
    return max(1, round(columns * -math.log(max(1 - density, 1e-9))))


def _pairs(spark: SparkSession, rows: int | DataFrame, columns: int, density: float, seed: int) -> DataFrame:
    """About density * columns draws for each row (a number of them, or a table of their places id), distinct; no pair is made that isn't drawn."""
    ids = spark.range(rows) if isinstance(rows, int) else rows
    drawn = ids.select(F.col("id").alias("a"), F.explode(F.sequence(F.lit(1), F.lit(draws_of(columns, density)))).alias("k"))
    return drawn.select("a", F.pmod(mixed(F.col("a"), F.col("k"), seed), F.lit(columns)).alias("b")).distinct()


def pairs_sql(rows: int, columns: int, density: float, seed: int) -> str:
    return f"SELECT DISTINCT a, ({mixed_sql('a', 'k', seed)} % {columns})::BIGINT AS b FROM (SELECT range::BIGINT AS a FROM range({rows})), (SELECT range::BIGINT AS k FROM range(1, {draws_of(columns, density) + 1}))"


def degree(draws: int, n: int) -> float:
    """The density at which draws_of() gives so many draws."""
    return -math.expm1(-draws / max(1, n))


def table_sql(keys: str, draws: int, seed: int = 1, digraph: bool = True, most: int = 1000) -> str:
    """SQL of digraph() or bipartite() over the places of a table's keys (SQL of one column, key), with a given number of draws."""
    pairs = f"SELECT DISTINCT a, ({mixed_sql('a', 'k', seed)} % n)::BIGINT AS b FROM (SELECT row_number() OVER (ORDER BY key) - 1 AS a, count(*) OVER () AS n FROM ({keys})), (SELECT range::BIGINT AS k FROM range(1, {draws + 1}))"
    return f"SELECT a AS src, b AS dst, ({mixed_sql('a', 'b', seed + 1)} % {most} + 1)::BIGINT AS w FROM ({pairs}) WHERE a <> b" if digraph else f"SELECT a AS l, b AS r FROM ({pairs})"


def digraph(spark: SparkSession, n: int, density: float, seed: int = 1, most: int = 1000, ids: DataFrame | None = None) -> DataFrame:
    """src, dst, w with weights 1..most and no loops; ids: a table of the n places, if there is one."""
    weight = F.pmod(mixed(F.col("a"), F.col("b"), seed + 1), F.lit(most)) + 1
    return _pairs(spark, n if ids is None else ids, n, density, seed).filter("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst"), weight.alias("w"))


def digraph_sql(n: int, density: float, seed: int = 1, most: int = 1000) -> str:
    return f"SELECT a AS src, b AS dst, ({mixed_sql('a', 'b', seed + 1)} % {most} + 1)::BIGINT AS w FROM ({pairs_sql(n, n, density, seed)}) WHERE a <> b"


def digraph_by_rows(ids: DataFrame, n: int, density: float, seed: int = 1, most: int = 1000) -> DataFrame:
    """digraph() over a table of the n places, of any density: a task makes the draws of one place at a time (a mark for each vertex), so that no pair is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k = np.arange(1, draws_of(n, density) + 1)
        for batch in batches:
            for a in batch.column("id").to_pylist():
                drawn = np.zeros(n, dtype=bool)
                drawn[draw(a, k, seed) % n] = True
                drawn[a] = False
                b = np.flatnonzero(drawn)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (np.full(len(b), a), b, draw(a, b, seed + 1) % most + 1)], ["src", "dst", "w"])

    parts = 8 * ids.sparkSession.sparkContext.defaultParallelism
    return ids.select("id").repartition(parts, "id").mapInArrow(run, "src long, dst long, w long")


def digraph_by_rows_sql(keys: str, density: float, seed: int = 1, most: int = 1000) -> str:
    """SQL of digraph_by_rows() over the places of a table's keys (SQL of one column, key)."""
    draws = f"greatest(1, round(n * '{-math.log(max(1 - density, 1e-9))!r}'::DOUBLE))::BIGINT"
    places = f"SELECT a, n, unnest(range(1, {draws} + 1)) AS k FROM (SELECT row_number() OVER (ORDER BY key) - 1 AS a, count(*) OVER () AS n FROM ({keys}))"
    return f"SELECT a AS src, b AS dst, ({mixed_sql('a', 'b', seed + 1)} % {most} + 1)::BIGINT AS w FROM (SELECT DISTINCT a, ({mixed_sql('a', 'k', seed)} % n)::BIGINT AS b FROM ({places})) WHERE a <> b"


def bipartite(spark: SparkSession, n: int, density: float, seed: int = 1, ids: DataFrame | None = None) -> DataFrame:
    """l, r with n vertices on each side."""
    return _pairs(spark, n if ids is None else ids, n, density, seed).select(F.col("a").alias("l"), F.col("b").alias("r"))


def bipartite_ideal(spark: SparkSession, n: int, parts: int, density: float, seed: int = 1, ids: DataFrame | None = None) -> DataFrame:
    """l, r, part: a perfect matching inside the parts, random edges beside it; part is null where an edge crosses."""
    planted = (spark.range(n) if ids is None else ids).select(F.col("id").alias("l"), F.col("id").alias("r"))
    both = planted.union(bipartite(spark, n, density, seed, ids)).distinct()
    return both.withColumn("part", F.when(F.col("l") % parts == F.col("r") % parts, (F.col("l") % parts).cast("int")))


def bipartite_adversarial(spark: SparkSession, n: int, parts: int, density: float, seed: int = 1, ids: DataFrame | None = None) -> DataFrame:
    """l, r, part: every edge crosses parts, so the first stage finds nothing."""
    e = bipartite(spark, n, density, seed, ids).filter(F.col("l") % parts != F.col("r") % parts)
    return e.withColumn("part", F.lit(None).cast("int"))


def grid(spark: SparkSession, rows: int, columns: int, ids: DataFrame | None = None) -> DataFrame:
    """src, dst, w of a grid: each vertex to its right and lower neighbour; w is the column's or row's number and one. ids: a table of the places, at least rows * columns."""
    cell = (spark.range(rows * columns) if ids is None else ids.filter(F.col("id") < rows * columns)).select("id", (F.col("id") / columns).cast("long").alias("i"), (F.col("id") % columns).alias("j"))
    right = cell.filter(F.col("j") < columns - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), (F.col("j") + 1).alias("w"))
    return right.unionByName(cell.filter(F.col("i") < rows - 1).select(F.col("id").alias("src"), (F.col("id") + columns).alias("dst"), (F.col("i") + 1).alias("w")))


def repeat(make, seeds=range(10)) -> DataFrame:
    """make(seed) for each seed, as one table with the seed."""
    out = None
    for seed in seeds:
        one = make(seed).withColumn("seed", F.lit(seed))
        out = one if out is None else out.unionByName(one)
    return out


def register(spark: SparkSession) -> None:
    """A source for spark.read.format("randgraph"): options n, density, seed; partitions are ranges of vertices."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Range(InputPartition):
        def __init__(self, low: int, high: int):
            self.low, self.high = low, high

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.n, self.density, self.seed = int(options["n"]), float(options["density"]), int(options.get("seed", 1))
            self.parts = int(options.get("parts", 4))

        def partitions(self):
            cut = [self.n * k // self.parts for k in range(self.parts + 1)]
            return [Range(a, b) for a, b in zip(cut, cut[1:])]

        def read(self, partition):
            def draw(a: int, k: int, seed: int) -> int:
                x = (a % PRIME * 48271 + k % PRIME * 69621 + seed * 40692 + 12345) % PRIME
                for more in (a, k, a):
                    x = (x * x + more) % PRIME
                return x

            for a in range(partition.low, partition.high):
                for b in {draw(a, k, self.seed) % self.n for k in range(1, draws_of(self.n, self.density) + 1)}:
                    if a != b:
                        yield a, b, draw(a, b, self.seed + 1) % 1000 + 1

    class RandomGraph(DataSource):
        @classmethod
        def name(cls) -> str:
            return "randgraph"

        def schema(self) -> str:
            return "src bigint, dst bigint, w bigint"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(RandomGraph)
