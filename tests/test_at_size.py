"""What large tables need: bounded tasks, whole orders, and the comparison's own rounding."""

import tracemalloc

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from tilegraph import graph, queries
from tilegraph.matching import match
from tilegraph.mst import trees
from tilegraph.operators import surface
from tilegraph.paths import local, paths, together
from tilegraph.plans import report
from tilegraph.sources import edges, generators
from tilegraph.sources.tables import TABLES
from tilegraph.streaming import links


def bytes_an_edge(make, edges):
    tracemalloc.start()
    kept = make()  # noqa: F841
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    return peak / edges


def test_sources_share_packed_edges(spark):
    e = spark.createDataFrame([(1, 2, 5), (2, 3, 1), (3, 1, 2)], "src long, dst long, w long")
    got = paths.all_pairs(e, spark.createDataFrame([(1,), (9,)], "id long"), parts=2)
    assert sorted(map(tuple, got.collect())) == [(1, 1, 0), (1, 2, 5), (1, 3, 6), (9, 9, 0)]
    assert "collect_list" not in report.formatted(got) and "cogroup" not in report.formatted(got).lower()


def test_matching_keeps_few_bytes_an_edge():
    rng = np.random.default_rng(1)
    l, r = (rng.integers(0, 20_000, 400_000).astype(np.int32) for _ in "lr")
    assert bytes_an_edge(lambda: match.LinkedSide(20_000, l, r), len(l)) < 40
    none = np.zeros(0, np.int64)
    mate, _ = match.matching_of([l.copy(), r.copy()], none, none, False)
    assert len(mate) == len(match.local_matching(l, r)[0]) == len(set(mate[:, 1].tolist()))


def test_forest_of_a_stream_searches_few_edges_at_a_time(monkeypatch):
    rng = np.random.default_rng(2)
    pairs = [(a, b, int(rng.integers(0, 9))) for a in range(40) for b in range(a + 1, 40)]
    frame, seen, search = pd.DataFrame(pairs, columns=["src", "dst", "w"]), [], trees._forest
    monkeypatch.setattr(trees, "TASK_EDGES", 50)
    monkeypatch.setattr(trees, "_forest", lambda f, *how: seen.append(len(f)) or search(f, *how))
    (got,) = trees._forest_of_stream(iter(np.array_split(frame, 78)))
    assert max(seen) <= 39 + 60 and sorted(map(tuple, got.values.tolist())) == sorted(map(tuple, search(frame, "array", "lazy").values.tolist()))


def test_prim_leaves_out_what_parts_do_not_keep(spark):
    e = spark.createDataFrame([(a, b, (a * b) % 7) for a in range(30) for b in range(a + 1, 30)], "src long, dst long, w long")
    expected = sorted(map(tuple, trees.prim(e).collect()))
    for kind in local.KINDS:
        assert sorted(map(tuple, trees.prim(e, kind, most=40).collect())) == expected
    assert trees.thinned(e, 40).count() < e.count()


def test_components_are_told_from_forests(spark, monkeypatch):
    e = spark.createDataFrame([(a + k, b + k, a + b) for k in (0, 100) for a in range(20) for b in range(a + 1, 20)], "src long, dst long, w long")
    monkeypatch.setattr(trees, "TASK_EDGES", 50)
    sizes, ask = [], trees.components
    monkeypatch.setattr(trees, "thinned", lambda e, most=50, of=trees.thinned: of(e, most))
    monkeypatch.setattr(trees, "components", lambda e: sizes.append(e.count()) or ask(e))
    assert sorted(map(tuple, trees.forest_by_component(e).collect())) == [(0, 20, sum(range(1, 20))), (100, 20, sum(range(1, 20)))]
    assert sizes[0] < e.count()


def test_matrix_rows_are_made_when_read():
    s, d = np.array([0, 1, 199_999]), np.array([1, 199_999, 0])
    g = local.Matrix(200_000, s, d, np.array([3, 0, 1]))
    assert local.search(g, 0, False)[0] == {0: 0, 1: 3, 199_999: 3}


def test_linked_nodes_keep_few_bytes_an_edge():
    rng = np.random.default_rng(3)
    s, d, w = (rng.integers(0, 20_000, 400_000) for _ in "sdw")
    assert bytes_an_edge(lambda: local.Linked(20_000, s, d, w), len(s)) < 60


def test_state_of_links_is_kept_by_vertex(spark, tmp_path):
    rows = [(1, "2024-01-01 00:00:01", 7, 2.0), (4, "2024-01-01 00:00:01", 7, 1.0), (2, "2024-01-01 00:00:09", 7, 5.0), (5, "2024-01-01 00:00:00", 7, 9.0), (3, "2024-01-01 00:00:02", 8, 3.0)]
    e = spark.createDataFrame(rows, "event_id long, ts string, user_id long, value double").select("event_id", F.col("ts").cast("timestamp_ntz").alias("ts"), "user_id", F.lit("a").alias("event_type"), "value", F.lit("").alias("props"))
    out = []
    for k in (0, 1):
        e.filter(F.col("event_id") % 2 == k).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        stream = links.latest(links.links(links.source(spark, f"{tmp_path}/in"), 3))
        q = stream.writeStream.outputMode("update").option("checkpointLocation", f"{tmp_path}/ck").foreachBatch(lambda b, _: out.extend(b.collect())).trigger(availableNow=True).start()
        q.awaitTermination()
        last = q.lastProgress["stateOperators"][0]["numRowsTotal"]
    assert last == 2  # vertices, not links
    got = spark.createDataFrame(out, stream.schema)
    assert sorted(map(tuple, links.last_of(got).collect())) == [(7, 1, 100), (7, 2, 500), (8, 0, 300)]


def test_band_join_meets_counts(spark):
    spark.createDataFrame([(1, k, 990 + k % 3) for k in range(60)] + [(2, 5, 990)], "src long, dst long, w long").createOrReplaceTempView("c")
    _, text, sql = surface.QUERIES["weight_band_join"]
    assert sorted(map(tuple, spark.sql(text).collect())) == sorted(map(tuple, spark.sql(sql).collect()))
    assert "count(*) AS k" in text


def test_places_of_equal_weights(spark):
    e = spark.range(4000).select((F.col("id") % 50).alias("src"), (F.col("id") + 100).alias("dst"), F.lit(9).cast("long").alias("w"))
    got = graph.rank_edges(e)
    assert "row_number" not in report.formatted(got)  # no window over what is equal in its first column
    ordered = sorted(tuple(r) for r in e.collect())
    assert [tuple(r) for r in got.orderBy("rank").select("src", "dst", "w").collect()] == ordered and got.agg(F.max("rank")).first()[0] == 4000


def test_windows_round_as_their_comparison(spark):
    at = ["2024-01-01 05:59:59.4", "2024-01-01 05:59:59.5", "2024-01-01 05:59:59.7", "2024-01-01 06:00:00.5"]
    spark.createDataFrame([(t, "a") for t in at], "t string, event_type string").selectExpr("CAST(t AS TIMESTAMP_NTZ) AS ts", "event_type").createOrReplaceTempView("events")
    six = 1704067200 + 21600
    assert sorted(map(tuple, spark.sql(surface.QUERIES["win_tumbling"][1]).collect())) == [(six - 21600, "a", 1), (six, "a", 3)]
    assert sorted(map(tuple, spark.sql(surface.QUERIES["win_sliding"][1]).collect())) == [(six - 21600, 1), (six - 10800, 4), (six, 3)]


def test_median_is_exact():
    assert "percentile_approx" not in surface.QUERIES["edges_approx"][1]


def test_bottlenecks_by_the_forest_equal_the_closure(spark):
    smallest = "/root/testdata/sf0.001"
    dense, by_forest = (queries.bottleneck(spark, smallest, most) for most in (2048, 0))
    assert sorted(map(tuple, by_forest.select("src", "dst", "rank").collect())) == sorted(map(tuple, dense.select("src", "dst", "rank").collect()))
    two = spark.createDataFrame([(1, 2, 5), (3, 4, 1), (2, 9, 7)], "u long, v long, w long")
    assert sorted(map(tuple, trees.minimax(two, 3).collect())) == [(1, 2, 5), (1, 9, 7), (2, 9, 7), (3, 4, 1)]


@pytest.mark.parametrize(
    "name, table",
    [("app_cube_plan", "lineitem"), ("block_size_estimate", "lineitem"), ("call_count", "events"), ("gen_adversarial", "customer"), ("gen_digraph", "customer"), ("gen_grid", "customer"), ("gen_ideal", "customer"), ("layout_positions", "lineitem"), ("padding_plan", "events"), ("schedule_is_valid", "lineitem"), ("speedup_report", "events"), ("src_random_graph", "lineitem")],
)
def test_generated_data_follows_a_given_table(spark, monkeypatch, name, table):
    read, smallest = [], "/root/testdata/sf0.001"
    for module in (queries, edges):
        monkeypatch.setattr(module, "load", lambda s, d, t, of=module.load: read.append(t) or of(s, d, t))
    got = queries.queries()[name](spark, smallest)
    assert table in read and got.count() == len(duckdb_rows(smallest, queries.oracle_sql()[name]))


def duckdb_rows(folder, sql):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    return con.sql(sql).fetchall()


@pytest.mark.parametrize("most_w", [5, 30_000, 10**6, 2**40])
def test_sources_searched_together_equal_single_searches(monkeypatch, most_w):
    monkeypatch.setattr(together, "GATHERED", 7)
    rng = np.random.default_rng(most_w)
    for n, m in ((30, 40), (50, 300), (40, 1_000)):  # some without a path, some of many edges a vertex
        s, d, w = rng.integers(0, n, m), rng.integers(0, n, m), rng.integers(0, most_w, m)
        ids = np.unique(np.concatenate([s, d])) * 10
        got = [tuple(r) for b in paths.searched([np.stack([s * 10, d * 10, w])], np.append(ids, 7)) for r in zip(*(c.to_pylist() for c in b.columns))]
        g = local.Arrays(len(ids), np.searchsorted(ids, s * 10), np.searchsorted(ids, d * 10), w)
        expected = [(int(ids[v]), int(ids[u]), x) for v in range(len(ids)) for u, x in local.search(g, v, False)[0].items()]
        assert sorted(got) == sorted([*expected, (7, 7, 0)])


def test_every_partition_has_a_part(spark, monkeypatch):
    names = paths.part_names(spark, 6)
    met = spark.createDataFrame([(x,) for x in names], "part int").repartition(6, "part").select(F.spark_partition_id()).distinct()
    assert met.count() == 6
    monkeypatch.setattr(local, "fastest", lambda *how, of=local.fastest, left=[1]: of(*how) if left and left.pop() else pytest.fail("a search for each source"))
    e = np.array([[a, (a * 7 + k) % 40, k + 1] for a in range(40) for k in range(3)]).T
    assert sum(b.num_rows for b in paths.searched([e], np.arange(40))) == 1600


def test_density_of_the_digraph_does_not_fall(spark):
    n = 150  # customers of the smallest tables
    got = queries.queries()["gen_digraph"](spark, "/root/testdata/sf0.001")
    rows = sorted(map(tuple, got.collect()))
    assert abs(len(rows) / (n * (n - 1)) - 0.3) < 0.02
    assert rows == sorted(map(tuple, generators.digraph(spark, n, 0.3).collect())) == sorted(duckdb_rows("/root/testdata/sf0.001", queries.oracle_sql()["gen_digraph"]))
    assert "distinct" not in report.formatted(got).lower() and "Aggregate" not in report.formatted(got)
