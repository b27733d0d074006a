"""Tiles: sizes, padding, places in a layout, and the way from edges to tiles and back.

A tile is a row (br, bc, cells) with cells the B x B little-endian int64 costs in row order; INF
stands for no path inside kernels only. Tiles without any path are absent, so padding is free.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

INF = np.int64(1 << 61)  # two of them still fit
TILES = "br int, bc int, cells binary"


@dataclass(frozen=True)
class Level:
    """A level of a memory hierarchy. victims: entries of a small fully associative buffer of evicted lines."""

    size: int
    assoc: int
    line: int
    victims: int = 0


#: The hierarchies that the published runs name.
HIERARCHIES = {
    "M700": (Level(32 << 10, 4, 32), Level(1 << 20, 8, 32)),
    "M750": (Level(64 << 10, 4, 32), Level(8 << 20, 1, 64)),
    "M300": (Level(32 << 10, 2, 32), Level(8 << 20, 1, 64)),
    "M500": (Level(64 << 10, 2, 64, 8), Level(4 << 20, 1, 64)),
    "SIM": (Level(16 << 10, 4, 32), Level(256 << 10, 8, 32)),
}


def block_size(size: int, assoc: int, elem_bytes: int = 8) -> int:
    """Three tiles fit the level's 4-way equivalent; each halving of associativity halves that."""
    return math.isqrt(size * min(assoc, 4) // 4 // (3 * elem_bytes))


def tune(run, candidates) -> dict[int, float]:
    """Seconds of run(block) for each candidate block."""
    import time

    out = {}
    for b in candidates:
        began = time.perf_counter()
        run(b)
        out[b] = time.perf_counter() - began
    return out


def padded(n: int, b: int, scheme: str) -> int:
    """tiled: the next multiple of b; recursive: b times a power of two."""
    tiles = -(-n // b)
    return b * (tiles if scheme == "tiled" else 1 << (tiles - 1).bit_length())


def spread_bits(x: Column, bits: int = 16) -> Column:
    out = F.lit(0).cast("long")
    for k in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(x.cast("long"), k).bitwiseAND(F.lit(1)), 2 * k))
    return out


def position(br: Column, bc: Column, grid: int, layout: str) -> Column:
    """Where a tile lies: block, rows of tiles; morton, quadrants of quadrants; row, its first cell's row."""
    if layout == "morton":
        return F.shiftleft(spread_bits(br), 1).bitwiseOR(spread_bits(bc))
    if layout == "block":
        return (br * grid + bc).cast("long")
    if layout == "row":
        return br.cast("long")
    raise ValueError(f"no layout {layout}")


def encode(tiles: DataFrame, grid: int, layout: str) -> DataFrame:
    """Tiles clustered in the layout's order."""
    placed = tiles.withColumn("pos", position(F.col("br"), F.col("bc"), grid, layout))
    return placed.repartitionByRange("pos").sortWithinPartitions("pos", "bc")


def from_edges(edges: DataFrame, b: int) -> DataFrame:
    """Tiles of edges between dense ids (src, dst, w), with a zero diagonal."""
    ends = edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct()
    cells = edges.select("src", "dst", "w").unionByName(ends.select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(0).cast("long").alias("w")))
    keyed = cells.select((F.col("src") / b).cast("int").alias("br"), (F.col("dst") / b).cast("int").alias("bc"), (F.col("src") % b).cast("int").alias("r"), (F.col("dst") % b).cast("int").alias("c"), "w")

    def build(group: pd.DataFrame) -> pd.DataFrame:
        tile = np.full((b, b), INF)
        np.minimum.at(tile, (group["r"], group["c"]), group["w"].to_numpy(np.int64))
        return pd.DataFrame({"br": [group["br"].iloc[0]], "bc": [group["bc"].iloc[0]], "cells": [tile.tobytes()]})

    return keyed.groupBy("br", "bc").applyInPandas(build, TILES)


def to_cells(tiles: DataFrame, b: int) -> DataFrame:
    """Rows (src, dst, dist) of all cells with a path."""

    def flat(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for br, bc, data in zip(batch["br"], batch["bc"], batch["cells"]):
                tile = np.frombuffer(data, np.int64).reshape(b, b)
                r, c = np.nonzero(tile < INF)
                yield pd.DataFrame({"src": r.astype(np.int64) + br * b, "dst": c.astype(np.int64) + bc * b, "dist": tile[r, c]})

    return tiles.select("br", "bc", "cells").mapInPandas(flat, "src long, dst long, dist long")
