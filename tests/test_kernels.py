"""Closure kernels, schedules, searches and the cache simulator, without Spark."""

import numpy as np
import pytest

from tilegraph.apsp import kernels
from tilegraph.blocks.blocks import INF, Level, block_size, padded
from tilegraph.matching.match import local_matching
from tilegraph.measure import cachesim
from tilegraph.paths import local


def random_matrix(n, density, seed):
    rng = np.random.default_rng(seed)
    m = np.where(rng.random((n, n)) < density, rng.integers(0, 50, (n, n)), INF)
    np.fill_diagonal(m, 0)
    return m


def brute(m):
    out = m.copy()
    for k in range(len(m)):
        for i in range(len(m)):
            for j in range(len(m)):
                out[i, j] = min(out[i, j], out[i, k] + out[k, j])
    return np.minimum(out, INF)


@pytest.mark.parametrize("seed", range(3))
@pytest.mark.parametrize("base", [1, 2, 8])
def test_recursive_order_gives_the_closure(seed, base):
    m = random_matrix(16, 0.2, seed)
    assert (kernels.close_by(kernels.quadrant_calls(16, base), m.copy()) == brute(m)).all()


@pytest.mark.parametrize("seed", range(3))
def test_tiled_order_gives_the_closure(seed):
    m = random_matrix(16, 0.2, seed)
    calls = ((t, l, r) for _, _, t, l, r in kernels.tiled_calls(4))
    assert (kernels.close_by(calls, m.copy(), 4) == brute(m)).all()


def test_plain_product_order_fails():
    m = random_matrix(16, 0.2, 1)
    wrong = [((i, j, 1), (i, k, 1), (k, j, 1)) for i in range(2) for j in range(2) for k in range(2)]
    assert (kernels.close_by(wrong, m.copy(), 8) != brute(m)).any()
    assert not kernels.versions_hold(wrong, 2)


def test_waves_and_versions():
    recursive = {g: list(kernels.quadrant_calls(g, 1)) for g in (2, 4, 8)}
    tiled = {g: [(t, l, r) for _, _, t, l, r in kernels.tiled_calls(g)] for g in (2, 4, 8)}
    assert [max(kernels.waves(c)) for c in recursive.values()] == [6, 24, 80]
    assert [max(kernels.waves(c)) for c in tiled.values()] == [6, 12, 24]
    assert all(kernels.versions_hold(c, g) for g, c in recursive.items())
    assert all(kernels.versions_hold(c, g) for g, c in tiled.items())


def test_block_sizes_and_padding():
    assert [block_size(32 << 10, 4, 4), block_size(32 << 10, 4, 8), block_size(1 << 10, 4, 4)] == [52, 36, 9]
    assert (padded(25, 4, "tiled"), padded(25, 4, "recursive")) == (28, 32)


def test_call_counts():
    assert cachesim.call_count(64, 8) == 585 == 1 + 8 + 64 + 512
    assert cachesim.call_count(64, 4) == 4681


CACHES = (Level(1024, 4, 32), Level(4096, 8, 32))


@pytest.mark.parametrize(
    ("how", "b", "layout", "expected"),
    [
        ("baseline", 64, "row", [(528_384, 32_729), (32_729, 32_625)]),
        ("tiled", 8, "block", [(557_056, 7_672), (7_672, 4_644)]),
        ("tiled", 8, "row", [(557_056, 64_712), (64_712, 6_824)]),
        ("quadrant", 8, "morton", [(557_056, 8_072), (8_072, 3_014)]),
    ],
)
def test_closure_misses(how, b, layout, expected):
    assert cachesim.counts(cachesim.closure_trace(64, b, how, layout), CACHES) == expected


def test_conflicts_and_victims():
    pair = np.array([0, 1024, 0, 1024])
    assert cachesim.lru_misses(pair // 32, Level(1024, 1, 32))[0].sum() == 4
    miss, hits = cachesim.lru_misses(pair // 32, Level(1024, 1, 32, 2))
    assert (miss.sum(), hits) == (2, 2)
    assert cachesim.lru_misses(pair // 32, Level(1024, 2, 32))[0].sum() == 2


@pytest.mark.parametrize("kind", local.KINDS)
@pytest.mark.parametrize("queue", local.QUEUES)
def test_search_equals_closure(kind, queue):
    m = random_matrix(30, 0.15, 5)
    np.fill_diagonal(m, INF)
    s, t = np.nonzero(m < INF)
    g = local.KINDS[kind](30, s, t, m[s, t])
    np.fill_diagonal(m, 0)
    d = brute(m)
    labels, _ = local.search(g, 0, False, local.QUEUES[queue])
    assert labels == {v: int(d[0, v]) for v in range(30) if d[0, v] < INF}


def test_matching_is_maximum():
    rng = np.random.default_rng(3)
    for _ in range(20):
        l, r = np.nonzero(rng.random((8, 9)) < 0.2)
        if not len(l):
            continue
        nbrs = [set(r[l == a]) for a in range(8)]
        deficit = max(bin(s).count("1") - len(set().union(*(nbrs[a] for a in range(8) if s >> a & 1))) for s in range(256))
        mate, _ = local_matching(l, r)
        assert len(mate) == 8 - deficit == len(set(mate.values()))
        start, _ = local_matching(l[l < 4], r[l < 4])
        assert len(local_matching(l, r, start)[0]) == len(mate)


@pytest.mark.parametrize("how", ["tiled", "quadrant"])
@pytest.mark.parametrize("layout", ["row", "block", "morton"])
def test_closures_run_on_each_layout(how, layout):
    m = random_matrix(16, 0.2, 4)
    m[m < INF] -= 0
    assert (kernels.close_stored(m.copy(), 4, how, layout) == brute(m)).all()
    assert (kernels.Stored(m, 4, layout).matrix() == m).all()


def test_waves_of_repeated_tiles():
    """Rounds in any order inside give the closure, also where different tiles hold the same."""
    for seed in range(40):
        rng = np.random.default_rng(seed)
        tile = random_matrix(4, 0.3, seed)
        m = np.where(np.kron(rng.random((8, 8)) < 0.4, np.ones((4, 4))) > 0, np.tile(tile, (8, 8)), INF)
        np.fill_diagonal(m, 0)
        calls = list(kernels.quadrant_calls(8, 1))
        order = np.lexsort((rng.random(len(calls)), kernels.waves(calls)))
        assert (kernels.close_by([calls[k] for k in order], m.copy(), 4) == kernels.close_stored(m.copy(), 4, "baseline")).all()


@pytest.mark.parametrize("grow", [False, True])
def test_search_by_whole_arrays(grow):
    rng = np.random.default_rng(7)
    s, t = np.nonzero(rng.random((40, 40)) < 0.08)
    w = rng.integers(0, 9, len(s))
    if grow:
        s, t, w = np.concatenate([s, t]), np.concatenate([t, s]), np.concatenate([w, w])
    g = local.Arrays(40, s, t, w)
    for root in range(5):
        labels, parents = local.search(g, root, grow)
        fast, fast_parents = local.search_arrays(g, root, grow)
        assert fast == labels
        assert set(fast_parents) == set(parents) and (not grow or fast_parents == parents)


def test_linked_and_array_matchings_agree():
    rng = np.random.default_rng(9)
    for _ in range(20):
        l, r = np.nonzero(rng.random((15, 14)) < 0.15)
        both = [local_matching(l, r, None, linked, touch) for linked, touch in ((True, None), (False, None), (False, lambda *_: None))]
        assert len({len(m) for m, _ in both}) == 1 and both[1] == both[2]
        assert all({*zip(m, m.values())} <= {*zip(l.tolist(), r.tolist())} for m, _ in both)


def test_traffic_stays_near_the_bound():
    assert len({round(cachesim.optimality_ratio(n, 3 * 32 * 32, 32), 6) for n in (256, 1024, 4096)}) == 1
    assert cachesim.tile_traffic(1024, 64) < cachesim.tile_traffic(1024, 8)
