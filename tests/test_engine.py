"""Distributed forms against the local ones on small graphs."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tilegraph import flow, graph, workloads
from tilegraph.apsp import closure
from tilegraph.blocks.blocks import Level
from tilegraph.matching import match
from tilegraph.measure import cachesim
from tilegraph.mst import trees
from tilegraph.paths import paths


def digraph(spark, n=12, share=0.25, seed=1):
    rng = random.Random(seed)
    rows = [(i, j, rng.randint(0, 30)) for i in range(n) for j in range(n) if i != j and rng.random() < share]
    return spark.createDataFrame(rows, "src long, dst long, w long")


def rows(df, *columns):
    return sorted(map(tuple, df.select(*columns).collect()))


def test_closures_agree(spark):
    e = digraph(spark)
    expected = rows(closure.relational(e, 12), "src", "dst", "dist")
    assert rows(closure.close(e, 12, 4), "src", "dst", "dist") == expected
    assert rows(closure.close(e, 12, 4, "quadrant", base=2), "src", "dst", "dist") == expected
    assert rows(closure.close(e, 12, 8, "waves"), "src", "dst", "dist") == expected
    assert rows(paths.all_pairs(e, graph.vertices(e)), "src", "dst", "dist") == expected


def test_searches_agree(spark):
    e = digraph(spark, 15, 0.15, 2)
    expected = rows(paths.single_source(e, 0), "id", "dist")
    assert rows(paths.bellman_ford(e, 0), "id", "dist") == expected
    assert rows(paths.bucketed(e, 0, 10), "id", "dist") == expected
    assert rows(paths.settle_one(e, 0), "id", "dist") == expected


def test_forests_agree(spark):
    e = graph.normalise(digraph(spark, 14, 0.2, 3), directed=False)
    expected = rows(trees.prim(e), "u", "v", "w")
    assert rows(trees.boruvka(e), "u", "v", "w") == expected
    assert rows(trees.partitioned(e, 3), "u", "v", "w") == expected
    assert rows(trees.partitioned(e, 9, 2), "u", "v", "w") == expected


def test_matchings_agree_and_are_covered(spark):
    e = digraph(spark, 16, 0.12, 4).select(F.col("src").alias("l"), F.col("dst").alias("r"))
    m = match.whole(e)
    n = m.count()
    assert match.is_matching(m) and match.is_maximal(e, m)
    assert match.cover(e, m).count() == n
    for parted in (match.pairing(e), match.arbitrary(e), match.adversarial(e)):
        assert match.two_stage(parted).count() == n
    assert match.two_stage(match.pairing(e), most_edges=0).count() == n
    assert match.layered(e).count() == n
    assert match.is_maximal(e, match.greedy(e))


def test_normalise(spark):
    e = spark.createDataFrame([(1, 2, 5), (1, 2, 3), (2, 1, 4), (3, 3, 1), (None, 1, 1)], "src long, dst long, w long")
    assert rows(graph.normalise(e), "src", "dst", "w") == [(1, 2, 3), (2, 1, 4)]
    assert rows(graph.normalise(e, directed=False), "src", "dst", "w") == [(1, 2, 3)]
    assert rows(graph.compact_ids(graph.vertices(graph.normalise(e))), "id", "idx") == [(1, 0), (2, 1)]


def test_strong_components(spark):
    e = spark.createDataFrame([(1, 2, 1), (2, 3, 1), (3, 1, 1), (3, 4, 1), (4, 5, 1), (5, 4, 1), (6, 1, 1)], "src long, dst long, w long")
    expected = [(1, 1), (2, 1), (3, 1), (4, 4), (5, 4), (6, 6)]
    assert rows(paths.strong_components(e), "id", "component") == expected
    assert rows(paths.strong_components(e, 0), "id", "component") == expected


ALIKE = "0,5,7 0,9,3 0,10,7 0,13,7 1,2,7 1,4,6 1,9,7 1,12,6 2,3,3 2,4,8 2,12,8 3,4,2 3,12,2 4,13,7 5,14,2 6,7,6 7,11,1 8,0,8 8,6,1 10,5,2 12,11,0 13,4,0 13,10,0 14,0,3 14,2,4 14,15,5"


def test_waves_tell_operands_by_place(spark):
    """Different tiles of equal content are not the target itself."""
    e = spark.createDataFrame([tuple(map(int, x.split(","))) for x in ALIKE.split()], "src long, dst long, w long")
    expected = rows(closure.close(e, 16, 4, "tiled"), "src", "dst", "dist")
    assert rows(closure.close(e, 16, 4, "waves"), "src", "dst", "dist") == expected
    assert rows(closure.close(e, 16, 4, "quadrant", base=2, layout="morton"), "src", "dst", "dist") == expected
    assert rows(closure.close(e, 16, 4, "tiled", panel_bytes=0), "src", "dst", "dist") == expected


def test_chosen_method(spark):
    dense, sparse = digraph(spark, 12, 0.5, 5), digraph(spark, 12, 0.1, 6)
    for e, name in ((dense, "closure"), (sparse, "sources")):
        n = graph.vertices(e).count()
        assert closure.choose(n, e.count()) == name
        shifted = e.select((F.col("src") * 7 + 3).alias("src"), (F.col("dst") * 7 + 3).alias("dst"), "w")
        expected = [(a * 7 + 3, b * 7 + 3, d) for a, b, d in rows(paths.all_pairs(e, graph.vertices(e)), "src", "dst", "dist")]
        assert rows(closure.shortest(shifted), "src", "dst", "dist") == sorted(expected)


def test_matrix_too_large_for_a_task_is_refused(spark, monkeypatch):
    monkeypatch.setattr(closure, "MATRIX_BYTES", 1000)
    with pytest.raises(ValueError):
        closure.close(digraph(spark), 12, 4, "quadrant")


def test_negative_cycles(spark):
    e = spark.createDataFrame([(0, 1, 2), (1, 2, -5), (2, 0, 2), (3, 0, 1), (2, 4, 7)], "src long, dst long, w long")
    assert rows(closure.negative_cycles(closure.close(e, 5, 4, "tiled")), "id") == [(0,), (1,), (2,)]


def test_path_recovery(spark):
    e = digraph(spark, 15, 0.15, 2)
    dist = paths.single_source(e, 0)
    at = {(a, b): w for a, b, w in rows(e, "src", "dst", "w")}
    for target, d in rows(dist, "id", "dist")[::5]:
        path = [r["id"] for r in paths.recover(dist, e, 0, target).orderBy("step").collect()]
        if d == 0 or 0 in at.values():
            continue
        assert (path[0], path[-1], sum(at[x] for x in zip(path, path[1:]))) == (0, target, d)
    assert paths.recover(dist, e, 0, 999).count() == 0


def brute_cut(arcs, n, s, t):
    return min(sum(c for a, b, c in arcs if side >> a & 1 and not side >> b & 1) for side in range(1 << n) if side >> s & 1 and not side >> t & 1)


@pytest.mark.parametrize("parts", [1, 3])
def test_flow_equals_the_smallest_cut(spark, parts):
    for seed in range(2):
        rng = random.Random(seed)
        arcs = [(a, b, rng.randint(0, 9)) for a in range(8) for b in range(8) if a != b and rng.random() < 0.35]
        got = flow.max_flow(spark.createDataFrame(arcs, "src long, dst long, cap long"), 0, 7, parts).first()
        assert got["flow"] == got["cut"] == brute_cut(arcs, 8, 0, 7)
    none = flow.max_flow(spark.createDataFrame([], "src long, dst long, cap long"), 0, 7, parts).first()
    assert (none["flow"], none["cut"]) == (0, 0)


def test_parts_of_matchings(spark):
    e = digraph(spark, 40, 0.2, 4).select(F.col("src").alias("l"), F.col("dst").alias("r"))
    parted = match.pairing(e, 2)
    assert rows(parted, "l", "r") == rows(e, "l", "r") and {r["part"] for r in parted.collect()} <= {None, 0, 1, 2, 3}
    local = match.local_stage(parted)
    assert match.is_matching(local)
    assert match.two_stage(parted).count() == match.whole(e).count()
    assert [match.parts_for(size, 100, 10_000) for size in (1 << 20, 1 << 16, 1 << 14)] == [1, 2, 8]
    path = spark.createDataFrame([(1, 1), (2, 1), (2, 5)], "l long, r long")
    m = spark.createDataFrame([(2, 1), (7, 7)], "l long, r long")
    assert rows(match.flip(m, path), "l", "r") == [(1, 1), (2, 5), (7, 7)]
    assert rows(match.union_of(m, m), "l", "r") == [(2, 1), (7, 7)]


def test_distributed_cache_equals_the_local_one(spark):
    rng = np.random.default_rng(2)
    addr = (rng.integers(0, 64, 3000) * 8 + rng.integers(0, 3, 3000) * 2048).astype(np.int64)
    trace = spark.createDataFrame([("a", k, int(x)) for k, x in enumerate(addr)], "run string, seq long, addr long")
    levels = [Level(512, 2, 32), Level(1024, 4, 32)]
    got = {r["metric"]: r["value"] for r in cachesim.misses(trace, levels, Level(4 * 256, 4, 256)).collect()}
    (n, m1), (_, m2) = cachesim.counts(addr, levels)
    assert (got["accesses"], got["l1_misses"], got["l2_misses"]) == (n, m1, m2)
    assert got["tlb_misses"] == cachesim.counts(addr, [Level(4 * 256, 4, 256)])[0][1]
    fetched, used = cachesim.words_used(addr, levels[0])
    assert got["pollution_ppm"] == (fetched - used) * 1_000_000 // fetched and fetched == 4 * m1


def test_experiments_move_as_reported(spark):
    """Tiles miss less than the sweep over the whole matrix, arrays less than linked lists, parts first looks at fewer edges where a matching lies in them."""
    closures = {(r["variant"], r["metric"]): r["value"] for r in workloads.closure_misses("W4", [("baseline", "baseline", 64, "row"), ("tiled", "tiled", 8, "block")], (64,))(spark, "").collect()}
    assert all(closures["tiled", m] < closures["baseline", m] for m in ("l1_misses", "l2_misses", "tlb_misses"))
    for grow in (False, True):
        found = {(r["variant"], r["metric"]): r["value"] for r in workloads.search_misses("W9", grow, 128)(spark, "").collect()}
        assert all(found["array", m] < found["linked", m] for m in ("accesses", "l1_misses", "l2_misses", "pollution_ppm"))
    best = {(r["variant"], r["density_ppm"] > 50_000): r["value"] for r in workloads.matching_planted("W13", False, ("scans",), 64)(spark, "").collect()}
    assert all(best["two_stage", dense] < best["array", dense] for dense in (False, True))


def test_same_rows(spark):
    a = spark.createDataFrame([(1,), (1,), (2,)], "x long")
    assert graph.same(a, a.orderBy(F.desc("x"))) and not graph.same(a, a.distinct())


def test_places_and_sizes(spark):
    rng = random.Random(4)
    e = spark.createDataFrame([(a, b, rng.randint(0, 4)) for a in range(12) for b in range(a + 1, 12)], "src long, dst long, w long")
    ordered = sorted(rows(e, "w", "src", "dst"))
    assert rows(graph.rank_edges(e), "rank", "w", "src", "dst") == [(k, *x) for k, x in enumerate(ordered, 1)]
    ids = spark.createDataFrame([(x,) for x in range(3, 33, 3)], "id long")
    assert [t for _, t in rows(graph.tiles_of(ids, "id", 4, "tile"), "id", "tile")] == [1, 1, 1, 2, 2, 2, 3, 3, 4, 4]
    with pytest.raises(ValueError):
        graph.for_one_task(ids, 9)
    assert graph.density_ppm(spark.createDataFrame([(1, 1), (1, 2), (2, 1)], "l long, r long"), "bipartite").first()["density_ppm"] == 750_000
