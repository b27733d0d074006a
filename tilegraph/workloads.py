"""The experiments: generated graphs, variants beside their baselines, and what each of them costs.

Rows are (workload, variant, n, density_ppm, metric, value). Graphs come from seeded whole-number
draws, so SQL on another engine makes the same ones. Runs are dealt to tasks; only counts leave them.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph import graph
from tilegraph.apsp import closure, kernels
from tilegraph.blocks import blocks
from tilegraph.matching import match
from tilegraph.measure import cachesim
from tilegraph.paths import local, paths
from tilegraph.session import materialise
from tilegraph.sources import generators

ROWS = "workload string, variant string, n long, density_ppm long, metric string, value long"
#: Scaled-down caches for traces of small problems: two levels, and eight entries for pages of 256 bytes.
SMALL = [blocks.Level(1024, 4, 32), blocks.Level(4096, 8, 32)]
PAGES = blocks.Level(8 * 256, 8, 256)
SEARCH = [blocks.Level(4096, 4, 32), blocks.Level(32768, 8, 32)]


def closure_misses(workload: str, runs: list[tuple[str, str, int, str]], sizes: tuple[int, ...] = (32, 64)) -> Callable:
    """Misses of closures. runs: variant, how, block, layout."""

    def make(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for k, n in zip(batch["k"], batch["n"]):
                name, how, b, layout = runs[k]
                addr = cachesim.closure_trace(int(n), min(b, int(n)), how, layout)
                for a in range(0, len(addr), 500_000):
                    part = addr[a : a + 500_000]
                    yield pd.DataFrame({"run": f"{name}/{n}", "seq": np.arange(a, a + len(part)), "addr": part})

    def run(spark: SparkSession, d: str) -> DataFrame:
        jobs = spark.createDataFrame([(k, n) for k in range(len(runs)) for n in sizes], "k int, n long").repartition(len(runs) * len(sizes))
        found = cachesim.misses(jobs.mapInPandas(make, "run string, seq long, addr long"), SMALL, PAGES)
        name = F.split("run", "/")
        return found.select(F.lit(workload).alias("workload"), name[0].alias("variant"), name[1].cast("long").alias("n"), F.lit(1_000_000).cast("long").alias("density_ppm"), "metric", "value")

    return run


def with_densities(make: Callable[[float], DataFrame], percents: tuple[int, ...]) -> DataFrame:
    """Edges of a graph for each density, with percent."""
    return generators.repeat(lambda p: make(p / 100), percents).withColumnRenamed("seed", "percent")


def each_graph(edges: DataFrame, key: str, measure: Callable[[pd.DataFrame], list[tuple]], schema: str) -> DataFrame:
    """measure() of each graph in a task of its own."""
    names = [x.split()[0] for x in schema.split(", ")]
    return edges.groupBy(key).applyInPandas(lambda g: pd.DataFrame(measure(g), columns=names), schema)


def numbered(g: pd.DataFrame, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    return tuple(g[c].to_numpy(np.int64) for c in ("src", "dst", "w"))


def both_ways(s: np.ndarray, t: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    return np.concatenate([s, t]), np.concatenate([t, s]), np.concatenate([w, w])


def search_density(workload: str, grow: bool, n: int | None, percents: tuple[int, ...], make: Callable[[SparkSession, str, int], DataFrame] | None = None) -> Callable:
    """Edges looked at, vertices reached and the result's total, of Dijkstra or Prim on linked lists and on arrays.

    Graphs are generated with n vertices, or given: make(spark, folder, percent), with n None; then the search begins at the smallest src.
    """

    given = make is not None  # tasks get no session

    def measure(g: pd.DataFrame) -> list[tuple]:
        return measured(*dense(g)) if given else measured(g, n, 0)

    def dense(g: pd.DataFrame) -> tuple[pd.DataFrame, int, int]:
        ids = np.unique(np.concatenate([g["src"], g["dst"]]))
        told = pd.DataFrame({"src": np.searchsorted(ids, g["src"]), "dst": np.searchsorted(ids, g["dst"]), "w": g["w"].to_numpy()})
        return told, len(ids), int(told["src"].min())

    def measured(g: pd.DataFrame, n: int, root: int) -> list[tuple]:
        s, t, w = both_ways(*numbered(g, n)) if grow else numbered(g, n)
        e, out = len(g), []
        possible = n * (n - 1) // (2 if grow else 1)
        for kind in ("linked", "array"):
            scans = 0

            def touch(what: str, at: int) -> None:
                nonlocal scans
                scans += what == "edge"

            labels, _ = local.search(local.KINDS[kind](n, s, t, w), root, grow, local.LazyHeap, touch)
            total = sum(x[0] if isinstance(x, tuple) else x for x in labels.values())
            out += [(workload, kind, n, e * 1_000_000 // possible, metric, value) for metric, value in (("scans", scans), ("reached", len(labels)), ("total", total))]
        return out

    def run(spark: SparkSession, d: str) -> DataFrame:
        def drawn(share: float) -> DataFrame:
            e = generators.digraph(spark, n, share)
            return graph.normalise(e, directed=False) if grow else e

        e = with_densities(drawn, percents) if make is None else generators.repeat(lambda p: make(spark, d, p), percents).withColumnRenamed("seed", "percent")
        return each_graph(e, "percent", measure, ROWS)

    return run


def search_misses(workload: str, grow: bool, n: int = 256, percent: int = 10) -> Callable:
    """Misses of Dijkstra or Prim on linked lists and on arrays: the address stream is made in a task, its sets are simulated apart."""

    def trace(g: pd.DataFrame) -> list[tuple]:
        s, t, w = both_ways(*numbered(g, n)) if grow else numbered(g, n)
        out = []
        for kind in ("linked", "array"):
            held = local.KINDS[kind](n, s, t, w)
            addr = cachesim.search_trace(lambda touch, held=held: local.search(held, 0, grow, local.LazyHeap, touch), held.words)
            out += [(f"{kind}/{len(g)}", k, int(a)) for k, a in enumerate(addr)]
        return out

    def run(spark: SparkSession, d: str) -> DataFrame:
        e = generators.digraph(spark, n, percent / 100)
        e = graph.normalise(e, directed=False) if grow else e
        found = cachesim.misses(each_graph(e.withColumn("one", F.lit(1)), "one", trace, "run string, seq long, addr long"), SEARCH)
        name = F.split("run", "/")
        possible = n * (n - 1) // (2 if grow else 1)
        return found.select(F.lit(workload).alias("workload"), name[0].alias("variant"), F.lit(n).cast("long").alias("n"), F.floor(name[1].cast("long") * 1_000_000 / possible).cast("long").alias("density_ppm"), "metric", "value")

    return run


def crossover(n: int = 128, percents: tuple[int, ...] = (1, 5, 10, 20, 40, 80)) -> Callable:
    """Closure against a search from each source: the same total, N^3 relaxations against the edges looked at; and which one choose() names."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        out = None
        for percent in percents:
            e = materialise(generators.digraph(spark, n, percent / 100), "edges")
            m = e.count()
            done = materialise(closure.close(e, n, 32, "tiled_local", base=16), "closed")
            ids = spark.range(n).select("id")
            searched = materialise(paths.all_pairs(e, ids), "searched")
            scans = searched.join(e.groupBy(F.col("src").alias("dst")).count(), "dst").agg(F.coalesce(F.sum("count"), F.lit(0)).alias("x"))
            loops = F.sum("dist").cast("long")
            told = lambda df, variant, metric, value: df.agg(value.alias("value")).select(F.lit("W10").alias("workload"), F.lit(variant).alias("variant"), F.lit(n).cast("long").alias("n"), F.lit(m * 1_000_000 // (n * (n - 1))).cast("long").alias("density_ppm"), F.lit(metric).alias("metric"), F.col("value").cast("long").alias("value"))
            rows = told(done, "closure", "total", loops).unionByName(told(searched, "sources", "total", loops)).unionByName(told(scans, "sources", "scans", F.sum("x")))
            fixed = [("W10", "closure", n, m * 1_000_000 // (n * (n - 1)), "relaxations", n**3), ("W10", closure.choose(n, m), n, m * 1_000_000 // (n * (n - 1)), "chosen", 1)]
            rows = rows.unionByName(spark.createDataFrame(fixed, ROWS))
            out = rows if out is None else out.unionByName(rows)
        return out

    return run


def parts_of(kind: str, l: np.ndarray, r: np.ndarray, part: np.ndarray) -> np.ndarray:
    """Part of each edge, negative where it crosses: given ones, or those of the pairing partitioner."""
    if kind == "given":
        return part
    quarter = lambda x: (x * 2654435761 >> 7) % 4
    ql, qr = quarter(l), quarter(r)
    best, chosen = -1, None
    for halves in match.PAIRINGS:
        half = np.zeros(4, dtype=np.int64)
        half[list(halves[1])] = 1
        inside = half[ql] == half[qr]
        if inside.sum() > best:
            best, chosen = int(inside.sum()), np.where(inside, half[ql], -1)
    return chosen


def matching_rows(workload: str, n: int, parted: str, measures: tuple[str, ...]) -> Callable[[pd.DataFrame], list[tuple]]:
    """Measures of the search on linked lists and on arrays, and of parts first, on one graph (l, r, part)."""

    def measure(g: pd.DataFrame) -> list[tuple]:
        l, r = (g[c].to_numpy(np.int64) for c in ("l", "r"))
        part = parts_of(parted, l, r, g["part"].fillna(-1).to_numpy(np.int64))
        found = {}
        for kind in ("linked", "array"):
            mate, scans = match.local_matching(l, r, None, kind == "linked")
            found[kind] = {"matched": len(mate), "local": 0, "scans": scans}
        mate, scans, first = match.two_stage_local(l, r, part)
        found["two_stage"] = {"matched": len(mate), "local": first, "scans": scans}
        for x in found.values():
            x["scans_ppm"] = x["scans"] * 1_000_000 // max(1, found["array"]["scans"])
            x["edges"] = len(g)
        found["two_stage"]["fewer_scans"] = int(found["two_stage"]["scans"] < found["array"]["scans"])
        ppm = len(g) * 1_000_000 // (n * n)
        told = [(kind, metric) for kind in found for metric in measures if metric in found[kind] and (metric != "scans_ppm" or kind != "linked")]
        return [(workload, kind, 2 * n, ppm, metric, found[kind][metric]) for kind, metric in told]

    return measure


CHECKED = ("matched", "edges")


def matching_density(workload: str, measures: tuple[str, ...], n: int = 256, percents: tuple[int, ...] = (10, 20, 30)) -> Callable:
    def run(spark: SparkSession, d: str) -> DataFrame:
        e = with_densities(lambda share: generators.bipartite(spark, n, share).withColumn("part", F.lit(None).cast("int")), percents)
        return each_graph(e, "percent", matching_rows(workload, n, "pairing", measures), ROWS)

    return run


def matching_planted(workload: str, worst: bool, measures: tuple[str, ...], n: int = 256, parts: int = 4, percents: tuple[int, ...] = (2, 10)) -> Callable:
    """Best case: a perfect matching lies inside the parts. Worst: every edge crosses, so the parts find nothing."""
    make = generators.bipartite_adversarial if worst else generators.bipartite_ideal

    def run(spark: SparkSession, d: str) -> DataFrame:
        e = with_densities(lambda share: make(spark, n, parts, share), percents)
        return each_graph(e, "percent", matching_rows(workload, n, "given", measures), ROWS)

    return run


def matching_average(workload: str, measures: tuple[str, ...], sizes: tuple[int, ...] = (128, 256), percent: int = 10) -> Callable:
    """Means over ten random inputs, parts by pairing."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        out = None
        for n in sizes:
            e = generators.repeat(lambda seed, n=n: generators.bipartite(spark, n, percent / 100, seed).withColumn("part", F.lit(None).cast("int")))
            each = each_graph(e, "seed", matching_rows(workload, n, "pairing", measures), ROWS)
            mean = each.groupBy("workload", "variant", "n", "metric").agg(F.floor(F.avg("density_ppm")).cast("long").alias("density_ppm"), F.floor(F.avg("value")).cast("long").alias("value"))
            out = mean if out is None else out.unionByName(mean)
        return out.select("workload", "variant", "n", "density_ppm", "metric", "value")

    return run


def matching_misses(workload: str, n: int = 128, percent: int = 10) -> Callable:
    """Misses of the search on linked nodes (two words) and on arrays (one), and of parts first on arrays."""

    def trace(g: pd.DataFrame) -> list[tuple]:
        l, r = (g[c].to_numpy(np.int64) for c in ("l", "r"))
        out = []
        for kind in ("linked", "array", "two_stage"):
            seen: list[int] = []

            def touch(what: str, at: int, kind=kind, seen=seen) -> None:
                if what == "label":
                    seen.append((1 << 30) + 8 * int(at))
                else:
                    seen.extend([16 * int(at), 16 * int(at) + 8] if kind == "linked" else [8 * int(at)])

            if kind == "two_stage":
                match.two_stage_local(l, r, parts_of("pairing", l, r, l), touch)
            else:
                match.local_matching(l, r, None, kind == "linked", touch)
            out += [(f"{kind}/{len(g)}", k, a) for k, a in enumerate(seen)]
        return out

    def run(spark: SparkSession, d: str) -> DataFrame:
        e = generators.bipartite(spark, n, percent / 100).withColumn("one", F.lit(1))
        found = cachesim.misses(each_graph(e, "one", trace, "run string, seq long, addr long"), [blocks.Level(1024, 4, 32), blocks.Level(8192, 8, 32)])
        name = F.split("run", "/")
        return found.select(F.lit(workload).alias("workload"), name[0].alias("variant"), F.lit(2 * n).cast("long").alias("n"), F.floor(name[1].cast("long") * 1_000_000 / (n * n)).cast("long").alias("density_ppm"), "metric", "value")

    return run


def block_search(spark: SparkSession, d: str, n: int = 64, level: blocks.Level = SMALL[0]) -> DataFrame:
    """Block sizes by experiment: first-level misses of the tiled closure for each, beside the estimate's block."""
    candidates = [b for b in (2, 4, 8, 16, 32) if n % b == 0]
    runs = [(str(b), "tiled", b, "block") for b in candidates]
    found = closure_misses("W3", runs, (n,))(spark, d).filter("metric = 'l1_misses'")
    estimate = blocks.block_size(level.size, level.assoc, 4)
    near = max(b for b in candidates if b <= estimate)
    return found.select(F.col("variant").cast("long").alias("block"), F.col("value").alias("misses"), (F.col("variant").cast("long") == near).alias("estimated"))


def speedup(rows: DataFrame, baseline: str) -> DataFrame:
    """(workload, variant, n, density_ppm, metric, ratio_ppm): the baseline's value over the variant's, in millionths."""
    on = ["workload", "n", "density_ppm", "metric"]
    base = rows.filter(F.col("variant") == baseline).select(*on, F.col("value").alias("base"))
    other = rows.filter((F.col("variant") != baseline) & (F.col("value") > 0))
    return other.join(base, on).select("workload", "variant", "n", "density_ppm", "metric", F.floor(F.col("base") * 1_000_000 / F.col("value")).cast("long").alias("ratio_ppm"))


def generated_closure(how: str, b: int, n: int = 96, percent: int = 5, **more) -> Callable:
    """Distances in a sparse generated graph: many tiles, some of them without a path."""
    return lambda spark, d: closure.close(materialise(generators.digraph(spark, n, percent / 100), "edges"), n, b, how, **more)


def layouts_agree(spark: SparkSession, d: str, edges: DataFrame, n: int, b: int = 8) -> DataFrame:
    """Closures that run on each layout, tiled and recursive: cells and their total."""
    out = None
    for how in ("tiled_local", "quadrant"):
        for layout in ("row", "block", "morton"):
            done = closure.close(edges, n, b, how, base=b, layout=layout)
            row = done.agg(F.lit(how.removesuffix("_local")).alias("method"), F.lit(layout).alias("layout"), F.count(F.lit(1)).alias("cells"), F.sum("dist").alias("total"))
            out = row if out is None else out.unionByName(row)
    return out


def timed_closures(spark: SparkSession, d: str, n: int = 256, b: int = 32, repeats: int = 3) -> DataFrame:
    """Microseconds (the least of some runs) of closures in one task: the sweep over the whole matrix, and tiles on each layout."""
    runs = [("baseline", "baseline", "row")] + [(f"{how}_{x}", how, x) for how in ("tiled", "quadrant") for x in ("row", "block", "morton")]
    e = generators.digraph(spark, n, 0.1)

    def measure(g: pd.DataFrame) -> list[tuple]:
        m = np.full((n, n), blocks.INF)
        s, t, w = numbered(g, n)
        m[s, t] = w
        np.fill_diagonal(m, 0)
        took = lambda how, layout: int(1_000_000 * min(blocks.tune(lambda _: kernels.close_stored(m.copy(), b, how, layout), range(repeats)).values()))
        return [("W2", name, n, len(g) * 1_000_000 // (n * (n - 1)), "microseconds", took(how, layout)) for name, how, layout in runs]

    return each_graph(e.withColumn("one", F.lit(1)), "one", measure, ROWS)
