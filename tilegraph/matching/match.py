"""Maximum matchings of bipartite graphs: augmenting search, and parts first then the whole."""

from __future__ import annotations

from array import array
from collections import deque
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.graph import for_one_task
from tilegraph.session import drop, materialise

MATCHING = "l long, r long"
#: Array elements that are handled at once.
BLOCK = 1 << 16


class LinkedSide:
    """Neighbours of left vertices as linked nodes (r, next), placed in the order in which shuffled edges arrive."""

    def __init__(self, n: int, l: np.ndarray, r: np.ndarray, seed: int = 1):
        order = np.random.default_rng(seed).permutation(len(l)).astype(np.int32)
        self.r, self.next, self.head = array("i", [-1]) * len(l), array("i", [-1]) * len(l), array("i", [-1]) * n
        for at in range(0, len(l), BLOCK):
            some = order[at : at + BLOCK]
            self.r[at : at + len(some)] = array("i", r[some].astype(np.int32).tobytes())
            for k, a in enumerate(l[some].tolist(), at):
                self.next[k], self.head[a] = self.head[a], k

    def each(self, a: int):
        k = self.head[a]
        while k >= 0:
            yield k, self.r[k]
            k = self.next[k]


class ArraySide:
    """Neighbours of left vertices as runs of one array."""

    def __init__(self, n: int, l: np.ndarray, r: np.ndarray):
        inside = len(l) == 0 or bool(((l[1:] > l[:-1]) | ((l[1:] == l[:-1]) & (r[1:] >= r[:-1]))).all())
        self.r = r if inside else r[np.lexsort((r, l))]
        self.at = np.concatenate([[0], np.cumsum(np.bincount(l, minlength=n))])

    def each(self, a: int):
        return zip(range(self.at[a], self.at[a + 1]), self.r[self.at[a] : self.at[a + 1]].tolist())


def _augment(graph, root: int, owner: np.ndarray, touch) -> tuple[int, dict[int, int], int]:
    """One breadth-first search, an edge at a time: the free end (or -1), where each right vertex was reached from, edges looked at."""
    came: dict[int, int] = {}
    todo, scans = deque([root]), 0
    while todo:
        a = todo.popleft()
        for k, b in graph.each(a):
            scans += 1
            if touch:
                touch("edge", k)
                touch("label", b)
            if b in came:
                continue
            came[b] = a
            if owner[b] < 0:
                return b, came, scans
            todo.append(int(owner[b]))
    return -1, came, scans


def _augment_arrays(graph: ArraySide, root: int, owner: np.ndarray, seen: np.ndarray, came: np.ndarray) -> tuple[int, int]:
    """The same, a whole array of neighbours at a time."""
    todo, scans = deque([root]), 0
    while todo:
        a = todo.popleft()
        nbrs = graph.r[graph.at[a] : graph.at[a + 1]]
        free = owner[nbrs] < 0
        k = int(free.argmax()) if len(nbrs) else 0
        if len(nbrs) and free[k]:
            came[nbrs[k]] = a
            return int(nbrs[k]), scans + k + 1
        scans += len(nbrs)
        new = nbrs[seen[nbrs] != root]
        seen[new], came[new] = root, a
        todo.extend(owner[new].tolist())
    return -1, scans


def local_matching(l: np.ndarray, r: np.ndarray, start: dict[int, int] | None = None, linked: bool = False, touch=None) -> tuple[dict[int, int], int]:
    """Left -> right of a maximum matching, from a start (left -> right), and how many edges were looked at.

    A breadth-first search from each free left vertex alternates edges outside and inside the
    matching up to a free right vertex; a vertex whose search fails is not tried again. linked: on linked
    nodes, the baseline; else on arrays.
    """
    if not len(l):
        return dict(start or {}), 0
    start = start or {}
    first = [np.fromiter(x, np.int64, len(start)) for x in (start.keys(), start.values())]
    mate, scans = matching_of([l, r], *first, linked, touch)
    return dict(mate.tolist()), scans


def placed(x: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """Places of x in ids, four bytes each, a block at a time."""
    out = np.empty(len(x), np.int32)
    for at in range(0, len(x), BLOCK):
        out[at : at + BLOCK] = np.searchsorted(ids, x[at : at + BLOCK])
    return out


def matching_of(sides: list[np.ndarray], start_l: np.ndarray, start_r: np.ndarray, linked: bool, touch=None) -> tuple[np.ndarray, int]:
    """local_matching() of the edges sides = [l, r], which it takes out of the list: rows (l, r) and the edges looked at.

    Beside the given arrays it holds 8 bytes an edge, later 4 on arrays and 8 on linked nodes.
    """
    r, l = sides.pop(), sides.pop()
    lefts, rights = (np.unique(np.concatenate([np.unique(x), more])) for x, more in ((l, start_l), (r, start_r)))
    li = placed(l, lefts)
    del l
    ri = placed(r, rights)
    del r
    if not linked and not touch:  # both in one number: sorted in place
        key = li.astype(np.int64)
        del li
        key <<= 32
        key |= ri
        key.sort()
        np.bitwise_and(key, 0xFFFFFFFF, out=ri, casting="unsafe")
        key >>= 32
        li = key.astype(np.int32)
        del key
    graph = (LinkedSide if linked else ArraySide)(len(lefts), li, ri)
    del li, ri
    mate, owner = np.full(len(lefts), -1), np.full(len(rights), -1)
    at = np.searchsorted(lefts, start_l), np.searchsorted(rights, start_r)
    mate[at[0]], owner[at[1]] = at[1], at[0]
    scans, seen, reached = 0, np.full(len(rights), -1), np.full(len(rights), -1)
    for root in range(len(lefts)):
        if mate[root] >= 0:
            continue
        if linked or touch:
            found, came, more = _augment(graph, root, owner, touch)
        else:
            found, more = _augment_arrays(graph, root, owner, seen, reached)
            came = reached
        scans += more
        while found >= 0:
            a = int(came[found])
            owner[found], mate[a], found = a, found, int(mate[a])
    held = np.flatnonzero(mate >= 0)
    return np.stack([lefts[held], rights[mate[held]]], axis=1).astype(np.int64), scans


def two_stage_local(l: np.ndarray, r: np.ndarray, part: np.ndarray, touch=None) -> tuple[dict[int, int], int, int]:
    """Matchings of the parts (numbers; negative: the edge crosses), then of the whole from their union: matching, edges looked at, size after the parts."""
    start: dict[int, int] = {}
    scans = 0
    for p in np.unique(part[part >= 0]):
        mate, more = local_matching(l[part == p], r[part == p], None, False, touch)
        start |= mate
        scans += more
    mate, more = local_matching(l, r, start, False, touch)
    return mate, scans + more, len(start)


def narrow(x: np.ndarray) -> np.ndarray:
    """Four bytes a number where they do."""
    return x.astype(np.int32) if len(x) and -(1 << 31) <= x.min() and x.max() < 1 << 31 else x.astype(np.int64)


def _matchings(rows: DataFrame, linked: bool = False) -> DataFrame:
    """A maximum matching of each part of rows (part, start, l, r), whose task keeps 8 bytes an edge of long ids below 2^31; start rows are its beginning."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: dict[tuple, list] = {}
        for batch in batches:
            part, start, l, r = (batch[c].to_numpy() for c in ("part", "start", "l", "r"))
            for key in {*zip(part.tolist(), start.tolist())}:
                mine = (part == key[0]) & (start == key[1])
                held.setdefault(key, []).append((narrow(l[mine]), narrow(r[mine])))
        for p in sorted({p for p, _ in held}):
            sides = [np.concatenate([x[k] for x in held.get((p, False), ())] or [np.zeros(0, np.int64)]) for k in (0, 1)]
            held.pop((p, False), None)
            begin = [np.concatenate([x[k] for x in held.get((p, True), ())] or [np.zeros(0, np.int64)]) for k in (0, 1)]
            mate, _ = matching_of(sides, *begin, linked)
            for at in range(0, len(mate), 100_000):
                yield pd.DataFrame(mate[at : at + 100_000], columns=["l", "r"])

    return rows.select("part", "start", "l", "r").mapInPandas(run, MATCHING)


def whole(edges: DataFrame, start: DataFrame | None = None, linked: bool = False) -> DataFrame:
    """Augments a start to a maximum matching in one task; start is a matching (l, r) of edges."""
    flagged = lambda df, is_start: df.select(F.lit(0).alias("part"), F.lit(is_start).alias("start"), "l", "r")
    rows = flagged(for_one_task(edges.select("l", "r")), False)
    if start is not None:
        rows = rows.unionByName(flagged(start, True))
    return _matchings(rows.repartition(1), linked)


def parts_for(level_bytes: int, vertices: int, edges: int, word: int = 8) -> int:
    """The fewest parts, a power of two, of which each fits a memory level: its array elements and its vertices' labels.

    Of the edges, a part of p holds about a share 1 / p (those inside it and those that cross).
    """
    whole, p = word * (edges + 3 * vertices), 1
    while whole > level_bytes * p and p < vertices:
        p *= 2
    return p


def quarters(edges: DataFrame) -> DataFrame:
    """Adds ql and qr: a quarter of each side's vertices, by arithmetic on the id."""
    q = lambda c: F.pmod(F.shiftright(F.col(c) * 2654435761, 7), F.lit(4)).cast("int")
    return edges.withColumns({"ql": q("l"), "qr": q("r")})


def pair_counts(edges: DataFrame) -> DataFrame:
    """(part_a, part_b, edges): edges between each two quarters, at most ten rows."""
    return quarters(edges).groupBy(F.least("ql", "qr").alias("part_a"), F.greatest("ql", "qr").alias("part_b")).agg(F.count(F.lit(1)).alias("edges"))


PAIRINGS = (((0, 1), (2, 3)), ((0, 2), (1, 3)), ((0, 3), (1, 2)))


def pairing_sizes(edges: DataFrame) -> DataFrame:
    """(pairing, internal): edges inside the two halves, for each way to pair the quarters."""
    counts = pair_counts(edges)
    rows = []
    for k, halves in enumerate(PAIRINGS):
        inside = F.lit(False)
        for a, b in halves:
            inside = inside | (F.col("part_a").isin(a, b) & F.col("part_b").isin(a, b))
        rows.append(counts.agg(F.lit(k).alias("pairing"), F.coalesce(F.sum(F.when(inside, F.col("edges"))), F.lit(0)).cast("long").alias("internal")))
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


def pairing(edges: DataFrame, levels: int = 1) -> DataFrame:
    """Edges with part: the half that holds both ends, null for crossing edges; 2^levels parts."""
    best = max(pairing_sizes(edges).collect(), key=lambda r: (r["internal"], -r["pairing"]))  # three rows
    half = {q: h for h, pair in enumerate(PAIRINGS[best["pairing"]]) for q in pair}
    side = lambda c: F.element_at(F.create_map(*(F.lit(x) for kv in half.items() for x in kv)), F.col(c))
    out = quarters(edges).withColumn("part", F.when(side("ql") == side("qr"), side("ql"))).drop("ql", "qr")
    if levels == 1:
        return out
    parts = [pairing(out.filter(F.col("part") == h).select(F.shiftright("l", 2).alias("l"), F.shiftright("r", 2).alias("r"), F.col("l").alias("l0"), F.col("r").alias("r0")), levels - 1).select(F.col("l0").alias("l"), F.col("r0").alias("r"), (F.col("part") * 2 + h).alias("part")) for h in (0, 1)]
    return parts[0].unionByName(parts[1]).unionByName(out.filter("part IS NULL"))


def arbitrary(edges: DataFrame, parts: int = 2, seed: int = 1) -> DataFrame:
    side = lambda c: F.pmod(F.xxhash64(F.lit(seed), F.lit(c), c), F.lit(parts)).cast("int")
    return edges.withColumn("part", F.when(side("l") == side("r"), side("l")))


def adversarial(edges: DataFrame) -> DataFrame:
    """Parts that hold one side each, so no edge is inside one."""
    return edges.withColumn("part", F.lit(None).cast("int"))


def local_stage(parted: DataFrame) -> DataFrame:
    """Maximum matchings of the parts; parts share no vertex, so together they are a matching."""
    inner = parted.filter("part IS NOT NULL").select("part", F.lit(False).alias("start"), "l", "r")
    return _matchings(inner.repartition("part"))


def two_stage(parted: DataFrame, most_edges: int = 50_000_000) -> DataFrame:
    """Parts first, then augmentation over all edges from there: in one task up to most_edges (counted), by layered rounds beyond."""
    start, edges = materialise(local_stage(parted), "start"), parted.select("l", "r")
    return layered(edges, start) if edges.count() > most_edges else whole(edges, start)


def greedy(edges: DataFrame) -> DataFrame:
    """An inclusion-maximal matching by handshakes: ends that prefer each other pair off, round by round."""
    left, out = materialise(edges.select("l", "r").distinct(), "edges"), None
    while not left.isEmpty():
        rank = F.struct(F.xxhash64("l", "r"), F.col("l"), F.col("r"))
        best_l = left.groupBy("l").agg(F.min_by("r", rank).alias("r"))
        best_r = left.groupBy("r").agg(F.min_by("l", rank).alias("l"))
        pairs = materialise(best_l.join(best_r, ["l", "r"]).select("l", "r"), "pairs")
        out = pairs if out is None else out.unionByName(pairs)
        rest = materialise(left.join(pairs.select("l"), "l", "left_anti").join(pairs.select("r"), "r", "left_anti").select("l", "r"), "edges")
        drop(left)
        left = rest
    return out if out is not None else edges.select("l", "r").limit(0)


def union_of(first: DataFrame, *others: DataFrame) -> DataFrame:
    """Matchings of parts that share no vertex, as one; a pair that several hold counts once."""
    for m in others:
        first = first.select("l", "r").unionByName(m.select("l", "r"))
    return first.distinct()


def layered(edges: DataFrame, start: DataFrame | None = None) -> DataFrame:
    """Rounds of vertex-disjoint augmenting paths found by layered search; no task holds the graph.

    Each layer keeps one way in to every vertex; ends pick one path each and roots one end each,
    so the paths of a round share no vertex.
    """
    e = materialise(edges.select("l", "r").distinct(), "edges")
    m = materialise(start.select("l", "r") if start is not None else greedy(e), "matching")
    while True:
        frontier = e.select("l").distinct().join(m.select("l"), "l", "left_anti").select("l", F.col("l").alias("root"), F.array("l").alias("path"))
        seen = m.sparkSession.createDataFrame([], "r long")
        found = None
        while True:
            step = frontier.join(e, "l").join(seen, "r", "left_anti")
            step = materialise(step.groupBy("r").agg(F.min(F.struct("root", "path")).alias("x")).select("r", "x.root", F.concat("x.path", F.array("r")).alias("path")), "layer")
            if step.isEmpty():
                break
            ends = step.join(m.select("r"), "r", "left_anti")
            if not ends.isEmpty():
                found = materialise(ends.groupBy("root").agg(F.min("path").alias("path")), "paths")
                break
            seen = seen.unionByName(step.select("r"))
            frontier = step.join(m, "r").select("l", "root", F.concat("path", F.array("l")).alias("path"))
        if found is None:
            return m
        # a path's tree is its root's alone, so paths of different roots share no vertex
        hops = found.select("root", F.posexplode("path").alias("i", "x"), "path").filter("i % 2 = 0").select(F.col("x").alias("l"), F.get("path", F.col("i") + 1).alias("r"))
        m = materialise(m.join(hops.select("l"), "l", "left_anti").unionByName(hops), "matching")


def flip(m: DataFrame, path: DataFrame) -> DataFrame:
    """Symmetric difference of a matching and the edges of a path."""
    return m.select("l", "r").exceptAll(path.select("l", "r")).unionAll(path.select("l", "r").exceptAll(m.select("l", "r")))


def is_matching(m: DataFrame) -> bool:
    return all(m.groupBy(c).count().filter("count > 1").isEmpty() for c in ("l", "r"))


def is_maximal(edges: DataFrame, m: DataFrame) -> bool:
    return edges.join(m.select("l"), "l", "left_anti").join(m.select("r"), "r", "left_anti").isEmpty()


def cover(edges: DataFrame, m: DataFrame) -> DataFrame:
    """(side, id): a vertex cover of the size of a maximum matching, from alternating reachability."""
    e = materialise(edges.select("l", "r").distinct(), "edges")
    m = materialise(m.select("l", "r"), "matching")
    reached = materialise(e.select("l").distinct().join(m.select("l"), "l", "left_anti"), "reached")
    while True:
        right = e.join(reached, "l", "left_semi").select("r").distinct()
        new = materialise(reached.union(right.join(m, "r").select("l")).distinct(), "reached")
        if new.count() == reached.count():
            break
        drop(reached)
        reached = new
    left = e.select("l").distinct().join(reached, "l", "left_anti").select(F.lit("l").alias("side"), F.col("l").alias("id"))
    return left.unionByName(right.select(F.lit("r").alias("side"), F.col("r").alias("id")))
