"""Kernels on numpy tiles; the same for any semiring given by its two operations."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np

from tilegraph.blocks.blocks import INF

#: Semirings: a name (kept when a task gets a copy), the choice between two paths, and the path through both.
MIN_PLUS = ("min_plus", np.minimum, lambda a, b: np.minimum(a + b, INF))
MIN_MAX = ("min_max", np.minimum, np.maximum)  # bottleneck paths
OR_AND = ("or_and", np.minimum, lambda a, b: np.where((a < INF) & (b < INF), np.int64(0), INF))  # reachability: 0 or INF


def relax(target: np.ndarray, left: np.ndarray, right: np.ndarray, semiring=MIN_PLUS) -> None:
    """Improves target by paths through each column of left and row of right, in order, in place.

    Operands may be one and the same array: each step reads its column and row as they are then.
    """
    name, better, extend = semiring
    if name == "min_plus" and left.min(initial=0) >= 0 and right.min(initial=0) >= 0:
        room = np.empty(target.shape, dtype=target.dtype)
        for k in range(left.shape[1]):
            np.add(left[:, k, None], right[None, k, :], out=room)  # without negative costs, what holds INF is never better
            np.minimum(target, room, out=target)
        return
    for k in range(left.shape[1]):
        better(target, extend(left[:, k, None], right[None, k, :]), out=target)


Block = tuple[int, int, int]  # first row, first column, size


def quadrant_calls(size: int, base: int) -> Iterator[tuple[Block, Block, Block]]:
    """Leaf calls (target, left, right) of the recursive order.

    A call on quadrants sweeps target quadrants through the first half of the intermediates and
    then back, in the opposite order, through the second half.
    """

    def visit(t: tuple[int, int], l: tuple[int, int], r: tuple[int, int], n: int):
        if n <= base:
            yield (*t, n), (*l, n), (*r, n)
            return
        h = n // 2
        there = [(i, j, 0) for i in (0, 1) for j in (0, 1)]
        for i, j, k in [*there, *((i, j, 1) for i, j, _ in reversed(there))]:
            yield from visit((t[0] + i * h, t[1] + j * h), (l[0] + i * h, l[1] + k * h), (r[0] + k * h, r[1] + j * h), h)

    yield from visit((0, 0), (0, 0), (0, 0), size)


def tiled_calls(grid: int) -> Iterator[tuple[int, str, Block, Block, Block]]:
    """Calls by tile coordinates: the pivot, its row and column, the rest; for every step."""
    for p in range(grid):
        yield p, "pivot", (p, p, 1), (p, p, 1), (p, p, 1)
        others = [x for x in range(grid) if x != p]
        for x in others:
            yield p, "panel", (p, x, 1), (p, p, 1), (p, x, 1)
            yield p, "panel", (x, p, 1), (x, p, 1), (p, p, 1)
        for x in others:
            for y in others:
                yield p, "rest", (x, y, 1), (x, p, 1), (p, y, 1)


def close_by(calls, matrix: np.ndarray, scale: int = 1, semiring=MIN_PLUS) -> np.ndarray:
    """Runs calls on one matrix in place."""
    at = lambda x: matrix[x[0] * scale : (x[0] + x[2]) * scale, x[1] * scale : (x[1] + x[2]) * scale]
    for t, l, r in calls:
        relax(at(t), at(l), at(r), semiring)
    return matrix


def waves(calls: list[tuple[Block, Block, Block]]) -> list[int]:
    """The earliest round of each call such that no call reads or writes what a round before or it still changes."""
    written: dict[Block, int] = {}
    read: dict[Block, int] = {}
    out = []
    for t, l, r in calls:
        w = 1 + max(written.get(t, 0), written.get(l, 0), written.get(r, 0), read.get(t, 0))
        out.append(w)
        written[t] = w
        for x in (l, r):
            if x != t:
                read[x] = max(read.get(x, 0), w)
    return out


def versions_hold(calls: list[tuple[Block, Block, Block]], grid: int) -> bool:
    """Whether each call finds its operands relaxed through all earlier steps (later ones do no harm)."""
    done: dict[tuple[int, int], int] = {}
    for t, l, r in calls:
        step = l[1]
        if r[0] != step:
            return False
        for x in (t, l, r):
            if done.get(x[:2], 0) < step:
                return False
        done[t[:2]] = max(done.get(t[:2], 0), step + 1) if done.get(t[:2], 0) == step else done.get(t[:2], 0)
    return all(done.get((i, j), 0) == grid for i in range(grid) for j in range(grid))


Kernel = Callable[[np.ndarray], np.ndarray]


def close_pivot(tile: np.ndarray, inner: int | None = None, semiring=MIN_PLUS) -> np.ndarray:
    """A diagonal tile's own closure; inner: by the recursion down to that size."""
    n = len(tile)
    if inner and n % inner == 0 and (n // inner) & (n // inner - 1) == 0:
        return close_by(quadrant_calls(n, inner), tile, 1, semiring)
    relax(tile, tile, tile, semiring)
    return tile


class Stored:
    """A matrix kept in a layout: row (one array), or tiles that each lie together, in block or Morton order."""

    def __init__(self, matrix: np.ndarray, b: int, layout: str):
        self.b, self.grid, self.layout, self.rows = b, len(matrix) // b, layout, matrix
        if layout != "row":
            tiles = matrix.reshape(self.grid, b, self.grid, b).swapaxes(1, 2)
            self.place = tile_places(self.grid, layout)
            self.tiles = np.empty((int(self.place.max()) + 1, b, b), dtype=matrix.dtype)
            self.tiles[self.place.ravel()] = tiles.reshape(-1, b, b)

    def at(self, block: Block) -> np.ndarray:
        i, j, _ = block
        if self.layout == "row":
            return self.rows[i * self.b : (i + 1) * self.b, j * self.b : (j + 1) * self.b]
        return self.tiles[self.place[i, j]]

    def matrix(self) -> np.ndarray:
        if self.layout == "row":
            return self.rows
        tiles = self.tiles[self.place.ravel()].reshape(self.grid, self.grid, self.b, self.b)
        return tiles.swapaxes(1, 2).reshape(len(self.rows), -1)


def tile_places(grid: int, layout: str) -> np.ndarray:
    """Number of each tile in its layout."""
    i, j = np.divmod(np.arange(grid * grid), grid)
    if layout == "morton":
        i, j = (sum(((x >> k) & 1) << (2 * k) for k in range(max(1, grid.bit_length()))) for x in (i, j))
        return ((i << 1) | j).reshape(grid, grid)
    return np.arange(grid * grid).reshape(grid, grid)


def close_stored(matrix: np.ndarray, b: int, how: str, layout: str = "row", semiring=MIN_PLUS) -> np.ndarray:
    """Closure of a matrix in one process: baseline (one sweep over all), tiled or quadrant, on a layout."""
    if how == "baseline":
        relax(matrix, matrix, matrix, semiring)
        return matrix
    stored = Stored(matrix, b, layout)
    calls = ((t, l, r) for _, _, t, l, r in tiled_calls(stored.grid)) if how == "tiled" else quadrant_calls(stored.grid, 1)
    for t, l, r in calls:
        relax(stored.at(t), stored.at(l), stored.at(r), semiring)
    return stored.matrix()
