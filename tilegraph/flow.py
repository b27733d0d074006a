"""Maximum flow by augmenting paths, on parts first and then on the whole, as with matchings."""

from __future__ import annotations

from collections import deque

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.session import materialise


class Network:
    """Residual network on arrays: arc k and its reverse k ^ 1; a vertex's arcs are a run of `arcs`."""

    def __init__(self, n: int, src: np.ndarray, dst: np.ndarray, cap: np.ndarray, used: np.ndarray):
        m = len(src)
        self.to, self.left = np.empty(2 * m, dtype=np.int64), np.empty(2 * m, dtype=np.int64)
        self.to[0::2], self.to[1::2] = dst, src
        self.left[0::2], self.left[1::2] = cap - used, used
        begin = np.empty(2 * m, dtype=np.int64)
        begin[0::2], begin[1::2] = src, dst
        self.arcs = np.argsort(begin, kind="stable")
        self.at = np.concatenate([[0], np.cumsum(np.bincount(begin, minlength=n))])
        self.n = n

    def reach(self, s: int, t: int) -> np.ndarray:
        """Arc by which each vertex was reached from s over what is left, -1 without one; ends early at t."""
        came = np.full(self.n, -1)
        seen = np.zeros(self.n, dtype=bool)
        seen[s] = True
        todo = deque([s])
        while todo and not seen[t]:
            v = todo.popleft()
            arcs = self.arcs[self.at[v] : self.at[v + 1]]
            arcs = arcs[(self.left[arcs] > 0) & ~seen[self.to[arcs]]]
            heads, first = np.unique(self.to[arcs], return_index=True)
            came[heads], seen[heads] = arcs[first], True
            todo.extend(heads.tolist())
        return came

    def augment(self, s: int, t: int) -> None:
        """Shortest augmenting paths until none is left."""
        while True:
            came = self.reach(s, t)
            if came[t] < 0:
                return
            path, v = [], t
            while v != s:
                path.append(came[v])
                v = int(self.to[came[v] ^ 1])
            path = np.array(path)
            most = self.left[path].min()
            self.left[path] -= most
            self.left[path ^ 1] += most


def _run(frame: pd.DataFrame, s: int, t: int) -> pd.DataFrame:
    src, dst, cap, used = (frame[c].to_numpy(np.int64) for c in ("src", "dst", "cap", "used"))
    ids = np.unique(np.concatenate([src, dst, [s, t]]))
    net = Network(len(ids), np.searchsorted(ids, src), np.searchsorted(ids, dst), cap, used)
    a, b = int(np.searchsorted(ids, s)), int(np.searchsorted(ids, t))
    net.augment(a, b)
    came = net.reach(a, b)
    side = came >= 0
    side[a] = True
    cut = side[np.searchsorted(ids, src)] & ~side[np.searchsorted(ids, dst)]
    return pd.DataFrame({"src": src, "dst": dst, "cap": cap, "used": net.left[1::2], "in_cut": cut})


ARCS = "src long, dst long, cap long, used long, in_cut boolean"


def arcs_of(edges: DataFrame, source: int, sink: int, parts: int = 1) -> DataFrame:
    """ARCS with a maximum flow from source to sink and the arcs of a smallest cut.

    edges: src, dst, cap (whole, not negative); loops go, parallel edges add up. parts > 1: vertices but for the two ends are
    dealt to parts, flows are augmented inside each part in tasks of their own, and their union, which is a
    flow since parts share the ends only, starts the search over the whole network in one task (40 bytes an edge).
    """
    e = edges.filter("src <> dst").groupBy("src", "dst").agg(F.sum("cap").alias("cap")).withColumn("used", F.lit(0).cast("long"))
    if parts > 1:
        end = lambda c: F.col(c).isin(source, sink)
        part = lambda c: F.pmod(F.xxhash64(F.col(c)), F.lit(parts))
        own = F.when(end("src") & end("dst"), F.lit(0)).when(end("src"), part("dst")).when(end("dst"), part("src")).when(part("src") == part("dst"), part("src"))
        dealt = materialise(e.withColumn("part", own), "arcs")
        inside = dealt.filter("part IS NOT NULL").groupBy("part").applyInPandas(lambda g: _run(g, source, sink), ARCS)
        e = materialise(inside.select("src", "dst", "cap", "used").unionByName(dealt.filter("part IS NULL").drop("part")), "start")
    return e.groupBy(F.lit("all").alias("g")).applyInPandas(lambda g: _run(g, source, sink), ARCS)


def max_flow(edges: DataFrame, source: int, sink: int, parts: int = 1) -> DataFrame:
    """(flow, cut): the flow's value, and the capacity of a cut of that size, which proves it largest."""
    out = F.sum(F.when(F.col("src") == source, F.col("used")).when(F.col("dst") == source, -F.col("used")).otherwise(0))
    return arcs_of(edges, source, sink, parts).agg(F.coalesce(out, F.lit(0)).cast("long").alias("flow"), F.coalesce(F.sum(F.when(F.col("in_cut"), F.col("cap"))), F.lit(0)).cast("long").alias("cut"))
