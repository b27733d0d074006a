"""Shortest paths from sources: on one executor where the graph fits, else by rounds over adjacency arrays."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilegraph.graph import for_one_task
from tilegraph.layouts.layouts import adjacency
from tilegraph.paths import local, together
from tilegraph.session import drop, materialise


def single_source(edges: DataFrame, source: int, kind: str = "array", queue: str = "lazy") -> DataFrame:
    """(id, dist) by Dijkstra in one task; for graphs that fit an executor (16 bytes an edge), others are refused."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        ids = np.unique(np.concatenate([group["src"], group["dst"], [source]]))
        at = {v: k for k, v in enumerate(ids.tolist())}
        g = local.KINDS[kind](len(ids), np.searchsorted(ids, group["src"]), np.searchsorted(ids, group["dst"]), group["w"].to_numpy(np.int64))
        labels, _ = local.fastest(g, at[source], False, local.QUEUES[queue])
        return pd.DataFrame({"id": ids[list(labels)], "dist": list(labels.values())})

    return for_one_task(edges.select("src", "dst", "w")).groupBy(F.lit("all").alias("g")).applyInPandas(run, "id long, dist long")


#: Fewest sources of a task that are searched from together, and about as many rows of a batch of results.
TOGETHER, BATCH_ROWS = 8, 100_000
PAIRS = "src long, dst long, dist long"


def all_pairs(edges: DataFrame, sources: DataFrame, parts: int | None = None, most_edges: int = 50_000_000) -> DataFrame:
    """(src, dst, dist) by a search from each source (rows id); the edges, packed, go to every task (a part a core, or parts).

    A task searches from its sources in blocks (together.py), or from one after the other where it has few. It holds the edges
    and a block's distances: results leave it in batches of rows. More than most_edges edges are refused: use bucketed() for each source then.
    """
    spark = edges.sparkSession
    parts = parts or spark.sparkContext.defaultParallelism
    for_one_task(edges, most_edges)
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(16 << 20))  # packed rows are long

    def pack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame({"cells": [batch.to_numpy(np.int64).T.tobytes()]})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, wanted = [], []
        for batch in batches:
            ids, cells = batch.column("id"), batch.column("cells")
            wanted.append(ids.drop_null().to_numpy(zero_copy_only=False))
            held += [np.frombuffer(x.as_py(), np.int64).reshape(3, -1) for x in cells if x.is_valid]
        wanted = np.concatenate([np.zeros(0, np.int64), *wanted])
        if len(wanted):
            yield from searched(held, wanted)

    packed = edges.select("src", "dst", "w").mapInPandas(pack, "cells binary")
    names = part_names(spark, parts)
    copies = packed.select(F.explode(F.array(*map(F.lit, names))).alias("part"), F.lit(None).cast("long").alias("id"), "cells")
    dealt = sources.select(F.get(F.array(*map(F.lit, names)), F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int")).alias("part"), "id", F.lit(None).cast("binary").alias("cells"))
    return copies.unionByName(dealt).repartition(parts, "part").select("id", "cells").mapInArrow(run, PAIRS)


def part_names(spark: SparkSession, parts: int) -> list[int]:
    """A number for each of so many partitions that a shuffle by that number leads to."""
    tried = spark.range(64 * parts).select(F.col("id").cast("int").alias("x"))
    found = dict(tried.select(F.pmod(F.hash("x"), F.lit(parts)), "x").collect())
    return [found.get(k, k) for k in range(parts)]


def searched(held: list[np.ndarray], wanted: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Rows src, dst, dist of the wanted sources on packed edges, which are taken out of the list."""

    def rows(src: np.ndarray, dst: np.ndarray, dist: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64, copy=False)) for x in (src, dst, dist)], ["src", "dst", "dist"])

    ids, s, d, w = packed_edges(held)
    at = np.searchsorted(ids, wanted)
    known = ids[np.minimum(at, len(ids) - 1)] == wanted if len(ids) else np.zeros(len(wanted), dtype=bool)
    alone, at = wanted[~known], at[known]
    if len(alone):
        yield rows(alone, alone, np.zeros(len(alone)))
    if len(at) < TOGETHER or w.min(initial=0) < 0:
        g = local.Arrays(len(ids), s, d, w.astype(np.int64))
        for v in at.tolist():
            labels = local.fastest(g, v, False)[0]
            yield rows(np.full(len(labels), ids[v]), ids[list(labels)], np.array(list(labels.values())))
        return
    g = together.Together(len(ids), s, d, w)
    del s, d, w
    names = np.empty_like(ids)
    names[g.place] = ids
    for block in np.array_split(at, -(-len(at) // g.block())):
        found, none = g.distances(block)
        few = max(1, BATCH_ROWS // len(ids))
        for k in range(0, len(block), few):
            some, of = found[:, k : k + few].T, ids[block[k : k + few]]
            if int(some.max()) < none:
                yield rows(np.repeat(of, len(ids)), np.tile(names, len(of)), some.ravel())
            else:
                a, b = np.nonzero(some < none)
                yield rows(of[a], names[b], some[a, b])
        del found, some


def packed_edges(held: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Ids, and packed edges between their places with weights; takes them out of the list."""
    s, d, w = (np.concatenate([x[k] for x in held]) if held else np.zeros(0, np.int64) for k in range(3))
    held.clear()
    ids = np.unique(np.concatenate([np.unique(s), np.unique(d)]))
    kind = np.int32 if len(w) and 0 <= w.min() and w.max() < 1 << 31 else np.int64
    return ids, np.searchsorted(ids, s).astype(np.int32), np.searchsorted(ids, d).astype(np.int32), w.astype(kind)


def rounds(edges: DataFrame, source: int, settle, most: int | None = None) -> DataFrame:
    """(id, dist) by rounds. settle(open, reach) picks the labels whose edges are relaxed next.

    Labels and candidates have a row a vertex; candidates are pre-aggregated before the shuffle.
    """
    spark = edges.sparkSession
    adj = materialise(adjacency(edges), "adjacency")
    reach = adj.select("src", F.array_min(F.transform("nbrs", lambda x: x["w"])).alias("least")).agg(F.min("least")).first()[0] or 0
    labels = materialise(spark.createDataFrame([(source, 0, True)], "id long, dist long, open boolean"), "labels")
    done = 0
    while True:
        now = settle(labels, reach)
        if now is None or (most is not None and done > most):
            break
        done += 1
        chosen = labels.filter(F.col("open") & now)
        news = chosen.join(adj.select(F.col("src").alias("id"), "nbrs"), "id").select("dist", F.inline("nbrs")).groupBy(F.col("dst").alias("id")).agg(F.min(F.col("dist") + F.col("w")).alias("new"))
        both = labels.withColumn("was", F.col("open") & ~now).join(news, "id", "full")
        better = F.coalesce(F.col("new") < F.col("dist"), F.col("dist").isNull())
        step = both.select("id", F.least("dist", "new").alias("dist"), F.when(better, F.lit(True)).otherwise(F.coalesce("was", F.lit(False))).alias("open"))
        new = materialise(step, "labels")
        drop(labels)
        labels = new
    return labels.select("id", "dist")


def bellman_ford(edges: DataFrame, source: int, most: int | None = None) -> DataFrame:
    """Each round relaxes all labels that changed; negative weights are allowed, not negative cycles."""
    n = most if most is not None else edges.select(F.col("src").alias("x")).union(edges.select("dst")).distinct().count()

    def settle(labels: DataFrame, _: int):
        return None if labels.filter("open").isEmpty() else F.lit(True)

    out = rounds(edges, source, settle, n)
    back = edges.join(out.select(F.col("id").alias("src"), F.col("dist").alias("x")), "src").join(out.select(F.col("id").alias("dst"), F.col("dist").alias("y")), "dst")
    if not back.filter("x + w < y").isEmpty():
        raise ValueError("a cycle has negative weight")
    return out


def bucketed(edges: DataFrame, source: int, width: int | None = None) -> DataFrame:
    """Settles together all labels below the smallest open one plus the least weight (or plus width, the mean weight by default).

    Labels inside a width may improve later and are opened again; a wider bucket trades such repeats for rounds.
    """
    if width is None:
        width = int(edges.agg(F.avg("w")).first()[0] or 0)

    def settle(labels: DataFrame, reach: int):
        low = labels.filter("open").agg(F.min("dist")).first()[0]
        return None if low is None else F.col("dist") <= low + max(reach, width)

    return rounds(edges, source, settle)


def settle_one(edges: DataFrame, source: int) -> DataFrame:
    """The textbook loop, a job for each extracted minimum; for tiny graphs."""

    def settle(labels: DataFrame, _: int):
        top = labels.filter("open").orderBy("dist", "id").limit(1).collect()
        return F.col("id") == top[0]["id"] if top else None

    return rounds(edges, source, settle)


def parents(edges: DataFrame, dist: DataFrame) -> DataFrame:
    """(id, parent): of the predecessors on a shortest path, the smallest."""
    a = dist.select(F.col("id").alias("src"), F.col("dist").alias("x"))
    b = dist.select(F.col("id").alias("dst"), F.col("dist").alias("y"))
    return edges.join(a, "src").join(b, "dst").filter("x + w = y AND y > 0").groupBy(F.col("dst").alias("id")).agg(F.min("src").alias("parent"))


def levels(edges: DataFrame, source: int) -> DataFrame:
    """(id, level) by breadth-first search."""
    one = edges.select("src", "dst", F.lit(1).cast("long").alias("w"))
    return bellman_ford(one, source).select("id", F.col("dist").alias("level"))


def recover(dist: DataFrame, edges: DataFrame, source: int, target: int, most: int = 64) -> DataFrame:
    """(step, id): one shortest path from the source to the target, empty without one.

    Parents are doubled: after k rounds a vertex knows its 2^k-th ancestor, so lg(path) rounds of joins mark it.
    """
    tree = parents(edges, dist).select("id", F.col("parent").alias("up"))
    up = materialise(tree.unionByName(tree.sparkSession.createDataFrame([(source, source)], "id long, up long")), "parents")
    path = dist.filter(F.col("id") == target).select("id")
    for _ in range(most):
        longer = path.unionByName(path.join(up, "id").select(F.col("up").alias("id"))).distinct()
        new = materialise(longer, "path")
        further = up.withColumnRenamed("up", "mid").join(up.select(F.col("id").alias("mid"), "up"), "mid").select("id", "up")
        up, path = materialise(further, "parents"), new
        if not path.filter(F.col("id") == source).isEmpty():
            break
    found = path.join(dist, "id")
    return found.select((F.row_number().over(Window.orderBy("dist", "id")) - 1).cast("long").alias("step"), "id")  # one path


def _strong_local(group: pd.DataFrame) -> pd.DataFrame:
    """Two depth-first passes: finishing order, then trees of the reversed graph."""
    there: dict[int, list[int]] = {}
    back: dict[int, list[int]] = {}
    for s, d in zip(group["src"].tolist(), group["dst"].tolist()):
        there.setdefault(s, []).append(d)
        back.setdefault(d, []).append(s)
    order, seen = [], set()
    for root in sorted({*there, *back}):
        stack = [(root, iter(there.get(root, ())))] if root not in seen else []
        seen.add(root)
        while stack:
            v, rest = stack[-1]
            u = next((x for x in rest if x not in seen), None)
            if u is None:
                order.append(v)
                stack.pop()
            else:
                seen.add(u)
                stack.append((u, iter(there.get(u, ()))))
    component: dict[int, int] = {}
    for root in reversed(order):
        if root in component:
            continue
        found, todo = [], [root]
        component[root] = root
        while todo:
            v = todo.pop()
            found.append(v)
            for u in back.get(v, ()):
                if u not in component:
                    component[u] = root
                    todo.append(u)
        least = min(found)
        component.update(dict.fromkeys(found, least))
    return pd.DataFrame({"id": list(component), "component": list(component.values())})


def strong_components(edges: DataFrame, local_edges: int = 5_000_000) -> DataFrame:
    """(id, component): vertices that reach each other; component is the smallest id.

    Up to local_edges edges in one task. Beyond, vertices without a way in or out are taken off in
    rounds, then the smallest vertex left is the pivot, and what it reaches both ways its component.
    """
    e = materialise(edges.select("src", "dst"), "edges")
    if e.count() <= local_edges:
        return e.groupBy(F.lit("all").alias("g")).applyInPandas(_strong_local, "id long, component long")
    left = materialise(e.select(F.col("src").alias("id")).union(e.select("dst")).distinct(), "ids")
    out = e.sparkSession.createDataFrame([], "id long, component long")
    while not left.isEmpty():
        e = materialise(e.join(left.select(F.col("id").alias("src")), "src", "left_semi").join(left.select(F.col("id").alias("dst")), "dst", "left_semi"), "edges")
        core = materialise(e.select(F.col("src").alias("id")).distinct().join(e.select(F.col("dst").alias("id")).distinct(), "id"), "core")
        alone = left.join(core, "id", "left_anti").select("id", F.col("id").alias("component"))
        if not alone.isEmpty():
            out, left = out.unionByName(materialise(alone, "alone")), core
            continue
        v, w = core.agg(F.min("id")).first()[0], F.lit(1).cast("long").alias("w")
        there = bellman_ford(e.select("src", "dst", w), v).select("id")
        back = bellman_ford(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), w), v).select("id")
        found = materialise(there.join(back, "id").select("id", F.lit(v).cast("long").alias("component")), "component")
        out = out.unionByName(found)
        left = materialise(left.join(found, "id", "left_anti"), "ids")
    return out


def depth_first(edges: DataFrame, source: int) -> DataFrame:
    """(id, visit): order of a depth-first walk on one executor, smaller neighbours first."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        nbrs: dict[int, list[int]] = {}
        for s, d in zip(group["src"], group["dst"]):
            nbrs.setdefault(s, []).append(d)
        order, seen, stack = [], set(), [source]
        while stack:
            v = stack.pop()
            if v not in seen:
                seen.add(v)
                order.append(v)
                stack += sorted(nbrs.get(v, []), reverse=True)
        return pd.DataFrame({"id": order, "visit": range(len(order))})

    return for_one_task(edges.select("src", "dst")).groupBy(F.lit("all").alias("g")).applyInPandas(run, "id long, visit long")
