"""Searches that one executor runs on a graph that fits it: Dijkstra and Prim on three representations."""

from __future__ import annotations

import heapq
from array import array

import numpy as np

#: Elements of an array that become Python numbers at once.
BLOCK = 1 << 16


def packed(x: np.ndarray) -> array:
    """Eight bytes an element, read one by one as Python numbers."""
    return array("q", np.ascontiguousarray(x, dtype=np.int64).tobytes())


class Arrays:
    """Adjacency arrays: offsets, and for each vertex a run of (dst, w)."""

    words = 2

    def __init__(self, n: int, src: np.ndarray, dst: np.ndarray, w: np.ndarray):
        order = np.lexsort((dst, src))
        self.n, self.dst, self.w = n, dst[order], w[order]
        self.offsets = np.concatenate([[0], np.cumsum(np.bincount(src, minlength=n))])

    def each(self, v: int):
        a, b = self.offsets[v], self.offsets[v + 1]
        return zip(range(a, b), self.dst[a:b].tolist(), self.w[a:b].tolist())


class Linked:
    """Adjacency lists: nodes (dst, w, next) placed in the order in which shuffled edges arrive."""

    words = 3

    def __init__(self, n: int, src: np.ndarray, dst: np.ndarray, w: np.ndarray, seed: int | None = 1):
        order = np.lexsort((dst, src)) if seed is None else np.random.default_rng(seed).permutation(len(src))
        self.n, self.dst, self.w = n, packed(dst[order]), packed(w[order])
        self.next, self.head = array("q", [-1]) * len(order), array("q", [-1]) * n
        for a in range(0, len(order), BLOCK):
            for k, v in enumerate(src[order[a : a + BLOCK]].tolist(), a):
                self.next[k], self.head[v] = self.head[v], k

    def each(self, v: int):
        k = self.head[v]
        while k >= 0:
            yield k, self.dst[k], self.w[k]
            k = self.next[k]


class Matrix:
    """Adjacency matrix; a cell without an edge is negative. Beyond most_bytes of cells a row is made when it is read."""

    words = 1

    def __init__(self, n: int, src: np.ndarray, dst: np.ndarray, w: np.ndarray, most_bytes: int = 128 << 20):
        self.n, self.cells, self.rows = n, None, None
        if 8 * n * n > most_bytes:
            self.rows = Arrays(n, src, dst, w)
        else:
            self.cells = np.full((n, n), -1, dtype=np.int64)
            self.cells[src, dst] = w

    def row(self, v: int) -> np.ndarray:
        if self.cells is not None:
            return self.cells[v]
        out, (a, b) = np.full(self.n, -1, dtype=np.int64), self.rows.offsets[v : v + 2]
        out[self.rows.dst[a:b]] = self.rows.w[a:b]
        return out

    def each(self, v: int):
        row = self.row(v)
        at = np.flatnonzero(row >= 0)
        return zip((v * self.n + at).tolist(), at.tolist(), row[at].tolist())


KINDS = {"array": Arrays, "linked": Linked, "matrix": Matrix}


class LazyHeap:
    """Binary heap; an improved label is pushed anew and the old entry skipped."""

    def __init__(self):
        self.items, self.best = [], {}

    def lower(self, key: int, label: int) -> None:
        self.best[key] = label
        heapq.heappush(self.items, (label, key))

    def pop(self):
        while self.items:
            label, key = heapq.heappop(self.items)
            if self.best.get(key) == label:
                del self.best[key]
                return label, key
        return None


class IndexedHeap:
    """Binary heap that knows each key's place, so a label is lowered where it stands."""

    def __init__(self):
        self.items, self.at = [], {}

    def _place(self, k: int, item) -> None:
        self.items[k] = item
        self.at[item[1]] = k

    def _up(self, k: int) -> None:
        item = self.items[k]
        while k and item < self.items[(k - 1) // 2]:
            self._place(k, self.items[(k - 1) // 2])
            k = (k - 1) // 2
        self._place(k, item)

    def _down(self, k: int) -> None:
        item, n = self.items[k], len(self.items)
        while (c := 2 * k + 1) < n:
            if c + 1 < n and self.items[c + 1] < self.items[c]:
                c += 1
            if item <= self.items[c]:
                break
            self._place(k, self.items[c])
            k = c
        self._place(k, item)

    def lower(self, key: int, label: int) -> None:
        k = self.at.get(key)
        if k is None:
            self.items.append((label, key))
            k = len(self.items) - 1
        else:
            self.items[k] = (label, key)
        self._up(k)

    def pop(self):
        if not self.items:
            return None
        top, last = self.items[0], self.items.pop()
        del self.at[top[1]]
        if self.items:
            self.items[0] = last
            self._down(0)
        return top


class ScanQueue:
    """All labels in one place; the smallest is found by looking at each."""

    def __init__(self):
        self.labels = {}

    def lower(self, key: int, label: int) -> None:
        self.labels[key] = label

    def pop(self):
        if not self.labels:
            return None
        key = min(self.labels, key=lambda k: (self.labels[k], k))
        return self.labels.pop(key), key


QUEUES = {"lazy": LazyHeap, "indexed": IndexedHeap, "scan": ScanQueue}


def search(graph, root: int, grow: bool, queue=LazyHeap, touch=None) -> tuple[dict[int, int], dict[int, int]]:
    """Labels and parents. grow=False: distances (Dijkstra); True: cheapest edge to the tree (Prim).

    touch(kind, index) is called for each element and label read: the address stream.
    Prim's edges rank by (w, smaller end, larger end), which makes the tree unique.
    """
    labels, parents, settled, q = {root: 0}, {}, {}, queue()
    q.lower(root, (0, 0, 0) if grow else 0)
    while (top := q.pop()) is not None:
        label, v = top
        settled[v] = labels[v]
        for at, u, w in graph.each(v):
            if touch:
                touch("edge", at)
                touch("label", u)
            if u in settled:
                continue
            new = (w, min(u, v), max(u, v)) if grow else settled[v] + w
            old = labels.get(u)
            if old is None or u == root or new < (old if not grow else old):
                labels[u], parents[u] = new, v
                q.lower(u, new)
    return settled, parents


def labels_of(n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Best labels, parents and what is done; searches of different components may share them."""
    return np.full(n, np.iinfo(np.int64).max), np.full(n, -1), np.zeros(n, dtype=bool)


def search_arrays(graph: Arrays, root: int, grow: bool, held: tuple | None = None) -> tuple[dict, dict[int, int]]:
    """search() on adjacency arrays, a vertex's whole array at a time; the heap is lazy."""
    n = graph.n
    best, parent, done = held or labels_of(n)
    best[root] = 0
    heap, order = [(0, root)], []
    while heap:
        label, v = heapq.heappop(heap)
        if done[v]:
            continue
        done[v] = True
        order.append(v)
        a, b = graph.offsets[v], graph.offsets[v + 1]
        u, new = graph.dst[a:b], graph.w[a:b]
        new = (new * n + np.minimum(u, v)) * n + np.maximum(u, v) if grow else new + label
        open_ = (new < best[u]) & ~done[u]
        u, new = u[open_], new[open_]
        np.minimum.at(best, u, new)  # parallel edges
        parent[u] = v
        for item in zip(new.tolist(), u.tolist()):
            heapq.heappush(heap, item)
    tell = (lambda x: (x // n // n, x // n % n, x % n)) if grow else (lambda x: x)
    return {v: 0 if v == root else tell(int(best[v])) for v in order}, {v: int(parent[v]) for v in order if v != root}


def by_arrays(graph, queue=LazyHeap) -> bool:
    """Whether search_arrays() holds the graph's labels in 64 bits."""
    return queue is LazyHeap and isinstance(graph, Arrays) and graph.n < 1 << 20 and (not len(graph.w) or int(np.max(graph.w)) < (1 << 62) // max(1, graph.n) ** 2)


def fastest(graph, root: int, grow: bool, queue=LazyHeap) -> tuple[dict, dict[int, int]]:
    """The search that the representation allows."""
    return search_arrays(graph, root, grow) if by_arrays(graph, queue) else search(graph, root, grow, queue)


def forest(graph, queue=LazyHeap) -> list[tuple[int, int, int]]:
    """Edges (u, v, w) of the spanning forest; the next tree starts at the smallest vertex not reached."""
    out, seen = [], set()
    held = labels_of(graph.n) if by_arrays(graph, queue) else None
    for v in range(graph.n):
        if v in seen:
            continue
        labels, parents = search_arrays(graph, v, True, held) if held else search(graph, v, True, queue)
        seen.update(labels)
        out += [(min(u, p), max(u, p), labels[u][0]) for u, p in parents.items()]
    return out
