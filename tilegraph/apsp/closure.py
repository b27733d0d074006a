"""All-pairs closure: tiled across the cluster, recursive inside a tile, and the row-wise baselines."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilegraph.apsp import kernels
from tilegraph.blocks.blocks import INF, TILES, from_edges, padded, to_cells
from tilegraph.graph import compact_ids, vertices
from tilegraph.paths.paths import all_pairs
from tilegraph.session import drop, materialise


def view(data: bytes, b: int) -> np.ndarray:
    return np.frombuffer(data, np.int64).reshape(b, b).copy()


#: Most bytes of panels that are sent to every task, and of a matrix that one task closes.
PANEL_BYTES, MATRIX_BYTES = 64 << 20, 1 << 30


def tiled(tiles: DataFrame, grid: int, b: int, inner: int | None = None, semiring=kernels.MIN_PLUS, panel_bytes: int = PANEL_BYTES) -> DataFrame:
    """Closure by steps over pivot tiles.

    The pivot's B x B cells go to the driver and into the tasks' closures. Panels of at most panel_bytes
    (2 N B cells) go to every task, so that no other tile moves; beyond, they are replicated G times
    (2 N^2 cells move in a step) and meet the other tiles by (br, bc).
    """
    now, previous = tiles.select("br", "bc", "cells"), None
    for p in range(grid):
        rows = now.filter((F.col("br") == p) & (F.col("bc") == p)).collect()  # one tile
        if not rows:
            continue
        pivot = kernels.close_pivot(view(rows[0]["cells"], b), inner, semiring)

        def panels(batches: Iterator[pd.DataFrame], p=p, pivot=pivot) -> Iterator[pd.DataFrame]:
            for batch in batches:
                out = []
                for br, bc, data in zip(batch["br"], batch["bc"], batch["cells"]):
                    t = view(data, b)
                    if br == p and bc == p:
                        t = pivot
                    elif br == p:
                        kernels.relax(t, pivot, t, semiring)
                    else:
                        kernels.relax(t, t, pivot, semiring)
                    out.append(t.tobytes())
                yield pd.DataFrame({"br": batch["br"], "bc": batch["bc"], "cells": out})

        on = (F.col("br") == p) | (F.col("bc") == p)
        band = now.filter(on).mapInPandas(panels, TILES)
        if 2 * grid * b * b * 8 <= panel_bytes:
            new = with_panels(now, band, on, p, b, grid, semiring)
        else:
            new = with_copies(now, band, on, p, b, grid, semiring)
        if previous is not None:
            drop(previous)
        now = previous = new
    return now


def with_panels(now: DataFrame, band: DataFrame, on: Column, p: int, b: int, grid: int, semiring) -> DataFrame:
    """A step's last phase where panels fit every task."""
    spark = now.sparkSession
    held = {(r["br"], r["bc"]): r["cells"] for r in band.collect()}  # 2 grid - 1 tiles, of checked size
    sent = spark.sparkContext.broadcast(held)

    def rest(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        panel = sent.value
        for batch in batches:
            out = []
            for br, bc, data in zip(batch["br"], batch["bc"], batch["cells"]):
                t = view(data, b) if data is not None else np.full((b, b), INF)
                if (br, p) in panel and (p, bc) in panel:
                    kernels.relax(t, view(panel[br, p], b), view(panel[p, bc], b), semiring)
                out.append(t.tobytes())
            yield pd.DataFrame({"br": batch["br"], "bc": batch["bc"], "cells": out})

    others = now.filter(~on)
    down, across = [i for i, j in held if j == p and i != p], [j for i, j in held if i == p and j != p]
    if down and across:
        there = {(r["br"], r["bc"]) for r in others.select("br", "bc").collect()}  # names only, grid^2 at most
        fresh = [(i, j, None) for i in down for j in across if (i, j) not in there]
        if fresh:  # tiles without a path so far
            others = others.unionByName(spark.createDataFrame(fresh, TILES))
    done = spark.createDataFrame([(i, j, bytes(x)) for (i, j), x in held.items()], TILES)
    new = materialise(others.mapInPandas(rest, TILES).unionByName(done), "tiles")
    sent.unpersist()
    return new


def with_copies(now: DataFrame, band: DataFrame, on: Column, p: int, b: int, grid: int, semiring) -> DataFrame:
    """A step's last phase where panels don't fit a task: copies of them meet the tiles by (br, bc)."""
    band = materialise(band, "band")
    all_of = F.explode(F.sequence(F.lit(0), F.lit(grid - 1)))
    left = band.filter((F.col("bc") == p) & (F.col("br") != p)).select("br", all_of.alias("bc"), F.lit(1).alias("role"), "cells").filter(F.col("bc") != p)
    right = band.filter((F.col("br") == p) & (F.col("bc") != p)).select(all_of.alias("br"), "bc", F.lit(2).alias("role"), "cells").filter(F.col("br") != p)
    met = now.filter(~on).select("br", "bc", F.lit(0).alias("role"), "cells").unionByName(left).unionByName(right)

    def rest(group: pd.DataFrame) -> pd.DataFrame:
        by = {r: c for r, c in zip(group["role"], group["cells"])}
        t = view(by[0], b) if 0 in by else np.full((b, b), INF)
        if 1 in by and 2 in by:
            kernels.relax(t, view(by[1], b), view(by[2], b), semiring)
        some = bool((t < INF).any())
        return pd.DataFrame({"br": group["br"].iloc[:1], "bc": group["bc"].iloc[:1], "cells": [t.tobytes()]})[: int(some)]

    new = materialise(band.unionByName(met.groupBy("br", "bc").applyInPandas(rest, TILES)), "tiles")
    drop(band)
    return new


def in_one_task(tiles: DataFrame, b: int, size: int, how: str, base: int, layout: str = "row", semiring=kernels.MIN_PLUS) -> DataFrame:
    """One task closes the whole matrix, kept in a layout of base x base tiles; larger ones than MATRIX_BYTES are refused."""
    if 8 * size * size > MATRIX_BYTES:
        raise ValueError(f"{size} x {size} cells are too many for one task: use tiled()")

    def run(group: pd.DataFrame) -> pd.DataFrame:
        m = np.full((size, size), INF)
        for br, bc, data in zip(group["br"], group["bc"], group["cells"]):
            m[br * b : (br + 1) * b, bc * b : (bc + 1) * b] = view(data, b)
        m = kernels.close_stored(m, base, how, layout, semiring)
        g = size // b
        rows = [(i, j, m[i * b : (i + 1) * b, j * b : (j + 1) * b].copy()) for i in range(g) for j in range(g)]
        return pd.DataFrame([(i, j, t.tobytes()) for i, j, t in rows if (t < INF).any()], columns=["br", "bc", "cells"])

    return tiles.groupBy(F.lit("all").alias("g")).applyInPandas(run, TILES)


def quadrant_waves(tiles: DataFrame, grid: int, b: int, semiring=kernels.MIN_PLUS) -> DataFrame:
    """The recursion's leaf calls on tiles, in rounds of calls that don't meet; for small grids.

    Which operand is the target itself is told by the tiles' places, never by their contents.
    """
    calls = list(kernels.quadrant_calls(grid, 1))
    rounds = kernels.waves(calls)
    spark, now, previous = tiles.sparkSession, tiles.select("br", "bc", "cells"), None
    for w in range(1, max(rounds) + 1):
        mine = [(t[0], t[1], l[0], l[1], r[0], r[1], l == t, r == t) for (t, l, r), x in zip(calls, rounds) if x == w]
        table = F.broadcast(spark.createDataFrame(mine, "ar int, ac int, lr int, lc int, rr int, rc int, own_left boolean, own_right boolean"))
        part = lambda role, x, y, own: table.filter(f"NOT {own}").select(F.col("ar"), F.col("ac"), F.lit(role).alias("role"), F.col(x).alias("br"), F.col(y).alias("bc"))
        operands = part(1, "lr", "lc", "own_left").unionByName(part(2, "rr", "rc", "own_right"))
        none = F.lit(False)
        met = now.join(operands, ["br", "bc"]).select(F.col("ar").alias("br"), F.col("ac").alias("bc"), "role", "cells", none.alias("own_left"), none.alias("own_right"))
        targets = table.select(F.col("ar").alias("br"), F.col("ac").alias("bc"), "own_left", "own_right")
        met = met.unionByName(now.join(targets, ["br", "bc"]).select("br", "bc", F.lit(0).alias("role"), "cells", "own_left", "own_right"))

        def step(group: pd.DataFrame) -> pd.DataFrame:
            by = {r: view(c, b) for r, c in zip(group["role"], group["cells"])}
            t = by.get(0, np.full((b, b), INF))
            left = t if group["own_left"].any() else by.get(1)
            right = t if group["own_right"].any() else by.get(2)
            if left is not None and right is not None:
                kernels.relax(t, left, right, semiring)
            some = bool((t < INF).any())
            return pd.DataFrame({"br": group["br"].iloc[:1], "bc": group["bc"].iloc[:1], "cells": [t.tobytes()]})[: int(some)]

        others = now.join(targets, ["br", "bc"], "left_anti")
        new = materialise(others.unionByName(met.groupBy("br", "bc").applyInPandas(step, TILES)), "wave")
        if previous is not None:
            drop(previous)
        now = previous = new
    return now


def rowwise(edges: DataFrame, n: int, checkpoint_every: int = 8) -> DataFrame:
    """Baseline: a row of N cells for each vertex, relaxed by one pivot row at a time."""
    inf = F.lit(None).cast("long")
    cells = edges.groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst", "w"))).alias("m"))
    ids = edges.sparkSession.range(n).select(F.col("id").alias("src"))
    rows = ids.join(cells, "src", "left").select("src", F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda j: F.when(j == F.col("src"), F.lit(0).cast("long")).otherwise(F.coalesce(F.element_at("m", j.cast("long")), inf))).alias("cells"))
    rows = rows_kept = materialise(rows, "rows")
    for k in range(n):
        pivot = rows.filter(F.col("src") == k).select(F.col("cells").alias("pivot"))
        through = F.get("cells", F.lit(k))
        rows = rows.crossJoin(F.broadcast(pivot)).select("src", F.zip_with("cells", "pivot", lambda a, b: F.least(a, through + b)).alias("cells"))  # one row against all
        if k % checkpoint_every == checkpoint_every - 1:
            rows, kept = materialise(rows, "rows"), rows_kept
            drop(kept)
            rows_kept = rows
    return rows.select("src", F.posexplode("cells").alias("dst", "dist")).filter("dist IS NOT NULL").select("src", F.col("dst").cast("long").alias("dst"), "dist")


def relational(edges: DataFrame, n: int, checkpoint_every: int = 5) -> DataFrame:
    """The same as rows (src, dst, dist): what enters the pivot meets what leaves it."""
    ends = edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct()
    d = edges.select("src", "dst", F.col("w").alias("dist")).unionByName(ends.select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(0).cast("long").alias("dist")))
    d = d_kept = materialise(d.groupBy("src", "dst").agg(F.min("dist").alias("dist")), "cells")
    for k in range(n):
        into = d.filter(F.col("dst") == k).select("src", F.col("dist").alias("x"))
        out = d.filter(F.col("src") == k).select("dst", F.col("dist").alias("y"))
        via = into.crossJoin(F.broadcast(out)).select("src", "dst", (F.col("x") + F.col("y")).alias("dist"))  # one pivot's edges
        d = d.unionByName(via).groupBy("src", "dst").agg(F.min("dist").alias("dist"))
        if k % checkpoint_every == checkpoint_every - 1:
            d, kept = materialise(d, "cells"), d_kept
            drop(kept)
            d_kept = d
    return d


def min_plus(a: DataFrame, b: DataFrame) -> DataFrame:
    """Min-plus product of (src, dst, dist) relations."""
    right = b.select(F.col("src").alias("mid"), F.col("dst").alias("to"), F.col("dist").alias("more"))
    return a.join(right, a["dst"] == right["mid"]).groupBy("src", F.col("to").alias("dst")).agg(F.min(F.col("dist") + F.col("more")).alias("dist"))


def negative_cycles(cells: DataFrame) -> DataFrame:
    """Vertices (id) that a closure's cells (src, dst, dist) put on a cycle of negative weight."""
    return cells.filter("src = dst AND dist < 0").select(F.col("src").alias("id"))


def choose(n: int, e: int, most_cells: int = 1 << 28) -> str:
    """Dense closure from a fifth of all edges on, while its cells fit; else a search from each source."""
    return "closure" if n > 1 and e >= 0.2 * n * (n - 1) and n * n <= most_cells else "sources"


def shortest(edges: DataFrame, b: int = 256) -> DataFrame:
    """(src, dst, dist) of any ids by the method that choose() names for the graph's size and density."""
    ids = materialise(compact_ids(vertices(edges)), "ids")
    n, e = ids.count(), edges.count()
    if choose(n, e) == "sources":
        return all_pairs(edges, ids.select("id"))
    dense = edges.join(ids.select(F.col("id").alias("src"), F.col("idx").cast("long").alias("a")), "src").join(ids.select(F.col("id").alias("dst"), F.col("idx").cast("long").alias("c")), "dst")
    done = close(materialise(dense.select(F.col("a").alias("src"), F.col("c").alias("dst"), "w"), "dense"), n, min(b, max(8, -(-n // 8))))
    back = lambda name, old: ids.select(F.col("id").alias(name), F.col("idx").cast("long").alias(old))
    return done.withColumnsRenamed({"src": "a", "dst": "c"}).join(back("src", "a"), "a").join(back("dst", "c"), "c").select("src", "dst", "dist")


def close(edges: DataFrame, n: int, b: int, how: str = "tiled", base: int | None = None, layout: str = "row", semiring=kernels.MIN_PLUS, **more) -> DataFrame:
    """(src, dst, dist) of dense ids 0..n-1.

    how: tiled or waves (across the cluster), or tiled_local, quadrant or baseline (in one task, with
    base x base tiles on a layout).
    """
    size = padded(n, b, "tiled" if how in ("tiled", "tiled_local", "baseline") else "recursive")
    tiles = materialise(from_edges(edges, b), "tiles")
    if how == "tiled":
        out = tiled(tiles, size // b, b, semiring=semiring, **more)
    elif how == "waves":
        out = quadrant_waves(tiles, size // b, b, semiring)
    elif how in ("tiled_local", "quadrant", "baseline"):
        out = in_one_task(tiles, b, size, how.removesuffix("_local"), base or b, layout, semiring)
    else:
        raise ValueError(f"no way {how}")
    return to_cells(out, b)
