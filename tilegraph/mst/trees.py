"""Spanning forests of undirected graphs (src < dst). Ties fall by (w, src, dst), so the forest is unique."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.paths import local
from tilegraph.session import drop, materialise

TREE = "u long, v long, w long"
#: Edges that a task's search takes at a time: some 100 MB with its labels.
TASK_EDGES = 500_000


def _forest(frame: pd.DataFrame, kind: str, queue: str) -> pd.DataFrame:
    if frame.empty:
        return pd.DataFrame({"u": [], "v": [], "w": []}, dtype="int64")
    s, d, w = (frame[c].to_numpy(np.int64) for c in ("src", "dst", "w"))
    ids = np.unique(np.concatenate([s, d]))
    a, b = np.searchsorted(ids, s), np.searchsorted(ids, d)
    g = local.KINDS[kind](len(ids), np.concatenate([a, b]), np.concatenate([b, a]), np.concatenate([w, w]))
    out = local.forest(g, local.QUEUES[queue])
    return pd.DataFrame([(ids[u], ids[v], x) for u, v, x in out], columns=["u", "v", "w"], dtype="int64")


def _forest_of_stream(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """The forest of all batches, from the forest so far and as many edges again (TASK_EDGES at least)."""
    held, new, least = [], 0, TASK_EDGES
    for batch in batches:
        held.append(batch)
        new += len(batch)
        if new >= least:
            held, new = [_forest(pd.concat(held), "array", "lazy").set_axis(["src", "dst", "w"], axis=1)], 0
            least = max(TASK_EDGES, len(held[0]))
    if held:
        yield _forest(pd.concat(held), "array", "lazy")


def of_parts(edges: DataFrame, parts: int) -> DataFrame:
    """Edges that the forest of their part keeps; parts are ranges of src, so that a part has few vertices."""
    dealt = edges.repartitionByRange(parts, "src", "dst") if parts > 1 else edges.coalesce(1)
    return dealt.mapInPandas(_forest_of_stream, TREE).select(F.col("u").alias("src"), F.col("v").alias("dst"), "w")


def parts_for(n: int) -> int:
    return max(8, -(-n // TASK_EDGES))


def thinned(edges: DataFrame, most: int = TASK_EDGES, fan: int = 8) -> DataFrame:
    """The edges if they are at most so many (counted), else those that forests of parts keep: the forest of the whole is in them."""
    kept, n = edges.select("src", "dst", "w"), edges.count()
    parts = parts_for(n)
    while n > most and parts:
        kept = materialise(of_parts(kept, parts), "kept")
        n, parts = kept.count(), parts // fan
    return kept


def prim(edges: DataFrame, kind: str = "array", queue: str = "lazy", most: int = TASK_EDGES) -> DataFrame:
    """Prim's search in one task, restarted for each component. Of more than most edges, those that no part's forest keeps are left out first."""
    return thinned(edges, most).groupBy(F.lit("all").alias("g")).applyInPandas(lambda g: _forest(g, kind, queue), TREE)


def partitioned(edges: DataFrame, parts: int | None = None, fan: int = 8) -> DataFrame:
    """Forests of edge partitions first; an edge that no part's forest keeps is in no forest of the whole.

    What the parts keep is dealt to a fan-th as many parts, and so on down to one: a task holds a
    forest, of less than a vertex an edge, and as many edges again. Parts: given, or by the edges' number.
    """
    kept = edges.select("src", "dst", "w")
    parts = parts or parts_for(edges.count())
    while parts > 1:
        kept = materialise(of_parts(kept, parts), "kept")
        parts = parts // fan
    return of_parts(kept, 1).select(F.col("src").alias("u"), F.col("dst").alias("v"), "w")


def boruvka(edges: DataFrame) -> DataFrame:
    """Rounds in which each component takes its cheapest edge out, at most lg N of them."""
    e = materialise(edges.select("src", "dst", "w"), "edges")
    comp = materialise(e.select(F.col("src").alias("id")).union(e.select("dst")).distinct().select("id", F.col("id").alias("c")), "components")
    tree = None
    while True:
        cross = e.join(comp.select(F.col("id").alias("src"), F.col("c").alias("a")), "src").join(comp.select(F.col("id").alias("dst"), F.col("c").alias("b")), "dst").filter("a <> b")
        out = cross.select(F.col("a").alias("c"), "b", "src", "dst", "w").unionByName(cross.select(F.col("b").alias("c"), F.col("a").alias("b"), "src", "dst", "w"))
        best = materialise(out.groupBy("c").agg(F.min(F.struct("w", "src", "dst", "b")).alias("x")).select("c", "x.*"), "best")
        if best.isEmpty():
            break
        mine = best.select(F.col("src").alias("u"), F.col("dst").alias("v"), "w").distinct()
        tree = mine if tree is None else tree.unionByName(mine)
        # each component points to the one its edge leads to; of two that point at each other the smaller is the root
        links = best.select(F.col("c"), F.col("b").alias("to"))
        back = links.select(F.col("c").alias("to"), F.col("to").alias("c2"))
        point = links.join(back, "to", "left").select("c", F.when((F.col("c2") == F.col("c")) & (F.col("c") < F.col("to")), F.col("c")).otherwise(F.col("to")).alias("to"))
        point = materialise(point, "point")
        while True:
            further = point.select(F.col("c").alias("to"), F.col("to").alias("far"))
            jump = materialise(point.join(further, "to", "left").select("c", F.coalesce("far", "to").alias("new"), "to"), "point")
            moved = not jump.filter("new <> to").isEmpty()
            point = jump.select("c", F.col("new").alias("to"))
            if not moved:
                break
        wider = materialise(comp.join(point, "c", "left").select("id", F.coalesce("to", "c").alias("c")), "components")
        drop(comp)
        comp = wider
    empty = edges.sparkSession.createDataFrame([], TREE)
    return empty if tree is None else materialise(tree, "tree")


def minimax(tree: DataFrame, parts: int | None = None) -> DataFrame:
    """(src, dst, w), src < dst: the least possible largest weight on a way between each two linked vertices, from the edges of a spanning forest.

    Taken by weight, an edge joins two sets, and is the answer for each pair across. Every task goes over the
    whole tree, and tells the pairs of its own share of the larger sets' vertices.
    """
    parts = parts or 2 * tree.sparkSession.sparkContext.defaultParallelism

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        part, out, rows = None, [], 0
        for batch in batches:
            for p, w, u, v in zip(*(batch[c].tolist() for c in ("part", "w", "u", "v"))):
                if p != part:
                    part, of, sets, mine = p, {}, {}, {}
                for x in (u, v):
                    if x not in of:
                        of[x], sets[x], mine[x] = x, [x], [x] * (x % parts == p)
                a, b = sorted((of[u], of[v]), key=lambda x: (len(sets[x]), x))
                left, right = np.array(mine[b], np.int64), np.array(sets[a], np.int64)
                if len(left):
                    left, right = np.repeat(left, len(right)), np.tile(right, len(left))
                    out.append(np.stack([np.minimum(left, right), np.maximum(left, right), np.full(len(left), w)]))
                    rows += len(left)
                sets[b] += sets[a]
                mine[b] += mine.pop(a)
                of.update(dict.fromkeys(sets.pop(a), b))
                if rows >= 100_000:
                    yield pd.DataFrame(np.concatenate(out, axis=1).T, columns=["src", "dst", "w"])
                    out, rows = [], 0
        if out:
            yield pd.DataFrame(np.concatenate(out, axis=1).T, columns=["src", "dst", "w"])

    copies = tree.select(F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"), "w", "u", "v")
    return copies.repartition(parts, "part").sortWithinPartitions("part", "w", "u", "v").mapInPandas(run, "src long, dst long, w long")


def components(edges: DataFrame) -> DataFrame:
    """(id, component): component is the smallest id that is linked."""
    both = materialise(edges.select("src", "dst").union(edges.select("dst", "src")).distinct(), "links")
    label = materialise(both.groupBy(F.col("src").alias("id")).agg(F.least("src", F.min("dst")).alias("component")), "labels")
    while True:
        near = both.join(label.select(F.col("id").alias("dst"), "component"), "dst").groupBy(F.col("src").alias("id")).agg(F.min("component").alias("near"))
        new = materialise(label.join(near, "id").select("id", F.least("component", "near").alias("component"), F.col("component").alias("was")), "labels")
        drop(label)
        label = new
        if new.filter("component < was").isEmpty():
            drop(both)
            return new.select("id", "component")


def forest_by_component(edges: DataFrame) -> DataFrame:
    """(component, vertices, weight): Prim for each component by itself; of large graphs, on the edges that forests of parts keep."""
    kept = materialise(thinned(edges), "kept")
    comp = components(kept)
    dealt = kept.join(comp.withColumnRenamed("id", "src"), "src")

    def run(group: pd.DataFrame) -> pd.DataFrame:
        t = _forest(group, "array", "lazy")
        return pd.DataFrame({"component": group["component"].iloc[:1], "vertices": [len(t) + 1], "weight": [int(t["w"].sum())]})

    return dealt.groupBy("component").applyInPandas(run, "component long, vertices long, weight long")
