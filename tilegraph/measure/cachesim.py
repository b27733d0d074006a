"""Trace-driven cache simulation, traffic and work counts.

Sets of a cache don't affect each other, so a level is simulated set by set: a grouped map over
the trace by set index. The misses of a level, in order, are the accesses of the next.
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilegraph.apsp.kernels import quadrant_calls, tiled_calls
from tilegraph.blocks.blocks import Level
from tilegraph.session import materialise


def lru_misses(lines: np.ndarray, level: Level) -> tuple[np.ndarray, int]:
    """Which accesses (line numbers in order) miss, and how many the victim buffer answered."""
    sets = level.size // level.line // level.assoc
    miss = np.zeros(len(lines), dtype=bool)
    held: list[OrderedDict[int, None]] = [OrderedDict() for _ in range(sets)]
    victims: OrderedDict[int, None] = OrderedDict()
    hits = 0
    for k, line in enumerate(lines.tolist()):
        own = held[line % sets]
        if line in own:
            own.move_to_end(line)
            continue
        if line in victims:
            del victims[line]
            hits += 1
        else:
            miss[k] = True
        own[line] = None
        if len(own) > level.assoc:
            old, _ = own.popitem(last=False)
            if level.victims:
                victims[old] = None
                if len(victims) > level.victims:
                    victims.popitem(last=False)
    return miss, hits


def counts(addresses: np.ndarray, levels: Iterable[Level]) -> list[tuple[int, int]]:
    """(accesses, misses) of each level, one trace in one process."""
    out = []
    for level in levels:
        miss, _ = lru_misses(addresses // level.line, level)
        out.append((len(addresses), int(miss.sum())))
        addresses = addresses[miss]
    return out


def simulate(trace: DataFrame, level: Level) -> DataFrame:
    """Misses (run, seq, addr) of traces (run, seq, addr) at a level without victim buffer; a task for each group of sets."""
    sets = level.size // level.line // level.assoc
    keyed = trace.select("run", "seq", "addr", F.pmod(F.floor(F.col("addr") / level.line), F.lit(sets)).alias("set"))
    one = Level(level.line * level.assoc, level.assoc, level.line)

    def run(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("seq")
        miss, _ = lru_misses(group["addr"].to_numpy() // level.line, one)
        return group.loc[miss, ["run", "seq", "addr"]]

    return keyed.groupBy("run", "set").applyInPandas(run, "run string, seq long, addr long")


def misses(trace: DataFrame, levels: list[Level], tlb: Level | None = None) -> DataFrame:
    """(run, metric, value): accesses and misses of each level, of page entries, and unused words of fetched lines in millionths.

    The misses of a level are the accesses of the next; a TLB is a level whose lines are pages, beside them.
    """
    trace = materialise(trace.select("run", "seq", "addr"), "trace")
    told = lambda df, metric: df.groupBy("run").agg(F.count(F.lit(1)).alias("value")).select("run", F.lit(metric).alias("metric"), "value")
    out, now = told(trace, "accesses"), trace
    for k, level in enumerate(levels):
        now = materialise(simulate(now, level), "misses")
        out = out.unionByName(told(now, f"l{k + 1}_misses"))
    if tlb is not None:
        out = out.unionByName(told(simulate(trace, tlb), "tlb_misses"))
    return out.unionByName(unused_words(trace, levels[0]))


def unused_words(trace: DataFrame, level: Level, word: int = 8) -> DataFrame:
    """(run, "pollution_ppm", value): share of the fetched words that are not used before their line goes."""
    sets = level.size // level.line // level.assoc
    one = Level(level.line * level.assoc, level.assoc, level.line)

    def run(group: pd.DataFrame) -> pd.DataFrame:
        fetched, used = words_used(group.sort_values("seq")["addr"].to_numpy(), one, word)
        return pd.DataFrame({"run": group["run"].iloc[:1], "fetched": [fetched], "used": [used]})

    keyed = trace.withColumn("set", F.pmod(F.floor(F.col("addr") / level.line), F.lit(sets)))
    each = keyed.groupBy("run", "set").applyInPandas(run, "run string, fetched long, used long")
    share = F.floor((F.sum("fetched") - F.sum("used")) * 1_000_000 / F.sum("fetched")).cast("long")
    return each.groupBy("run").agg(share.alias("value")).select("run", F.lit("pollution_ppm").alias("metric"), "value")


def direct_mapped(trace: DataFrame, size: int, line: int) -> DataFrame:
    """The same for one-way sets, without Python: an access hits if the set's last line was its own."""
    lines = trace.select("seq", "addr", F.floor(F.col("addr") / line).alias("line"))
    last = F.lag("line").over(Window.partitionBy(F.pmod("line", F.lit(size // line))).orderBy("seq"))
    return lines.withColumn("last", last).filter("last IS NULL OR last <> line").select("seq", "addr")


def words_used(addresses: np.ndarray, level: Level, word: int = 8) -> tuple[int, int]:
    """Words of the lines that a level fetches, and how many of them are used before their line goes."""
    sets, per = level.size // level.line // level.assoc, level.line // word
    held: list[OrderedDict[int, set]] = [OrderedDict() for _ in range(sets)]
    fetched = used = 0
    for a in addresses.tolist():
        line = a // level.line
        own = held[line % sets]
        if line not in own:
            fetched += per
            own[line] = set()
            if len(own) > level.assoc:
                used += len(own.popitem(last=False)[1])
        own.move_to_end(line)
        own[line].add(a % level.line // word)
    return fetched, used + sum(len(x) for own in held for x in own.values())


def cell_places(n: int, b: int, layout: str) -> np.ndarray:
    """Element number of each cell of an n x n matrix in a layout."""
    i, j = np.divmod(np.arange(n * n), n)
    if layout == "row":
        return np.arange(n * n)
    br, bc, grid = i // b, j // b, n // b
    if layout == "block":
        tile = br * grid + bc
    else:
        tile = sum((((br >> k) & 1) << (2 * k + 1)) | (((bc >> k) & 1) << (2 * k)) for k in range(max(1, grid.bit_length())))
    return tile * b * b + (i % b) * b + j % b


def closure_trace(n: int, b: int, how: str, layout: str = "row", elem: int = 4) -> np.ndarray:
    """Addresses that a closure loads: left(i,k), then right(k,j) and target(i,j) for each j."""
    place = cell_places(n, b, layout).reshape(n, n) * elem
    if how == "baseline":
        calls = [((0, 0, n), (0, 0, n), (0, 0, n))]
    elif how == "quadrant":
        calls = list(quadrant_calls(n, b))
    else:
        scale = lambda x: (x[0] * b, x[1] * b, b)
        calls = [(scale(t), scale(l), scale(r)) for _, _, t, l, r in tiled_calls(n // b)]
    out = []
    for (ti, tj, m), (li, lk, _), (rk, rj, _) in calls:
        for k in range(m):
            block = np.empty((m, 1 + 2 * m), dtype=np.int64)
            block[:, 0] = place[li : li + m, lk + k]
            block[:, 1::2] = place[rk + k, rj : rj + m]
            block[:, 2::2] = place[ti : ti + m, tj : tj + m]
            out.append(block.ravel())
    return np.concatenate(out)


def search_trace(run, words: int, base: int = 1 << 30) -> np.ndarray:
    """Addresses of a search: the words of each edge element, then the label behind it. run(touch) does the search."""
    out: list[int] = []

    def touch(kind: str, at: int) -> None:
        if kind == "edge":
            out.extend(8 * (words * at + k) for k in range(words))
        else:
            out.append(base + 8 * at)

    run(touch)
    return np.array(out, dtype=np.int64)


def call_count(n: int, b: int) -> int:
    """Calls of the recursion on an n x n matrix down to b: all levels of an 8-way tree."""
    levels = (n // b).bit_length() - 1
    return (8 ** (levels + 1) - 1) // 7


def tile_traffic(n: int, b: int) -> int:
    """Elements that move for (n/b)^3 relaxations of three tiles."""
    return 3 * n**3 // b


def relaxations(n: int) -> int:
    return n**3


def traffic_bound(n: int, capacity: int) -> float:
    """Elements that any order of the n^3 relaxations must move past a memory of `capacity` elements, up to a constant."""
    return n**3 / capacity**0.5


def optimality_ratio(n: int, capacity: int, b: int) -> float:
    """Traffic of b x b tiles over the bound; it stays the same as n grows."""
    return tile_traffic(n, b) / traffic_bound(n, capacity)
