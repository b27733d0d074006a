"""Registered queries work on whole graphs, whatever smaller graphs SQL is compared on."""

import pytest

from tilegraph import queries
from tilegraph.sources.tables import load

SMALLEST = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["matching_baseline_whole", "matching_array_whole", "matching_two_stage_whole", "matching_layered_whole", "matching_greedy"])
def test_matchings_take_every_line(spark, name):
    got = queries.queries()[name](spark, SMALLEST).first()
    orders = load(spark, SMALLEST, "orders").withColumnRenamed("o_orderkey", "l_orderkey")
    pairs = load(spark, SMALLEST, "lineitem").join(orders, "l_orderkey").select("o_custkey", "l_partkey").distinct().collect()
    assert got["edges"] == len(pairs)
    assert (got["left_n"], got["right_n"]) == (len({a for a, _ in pairs}), len({b for _, b in pairs}))
    most = min(got["left_n"], got["right_n"])
    assert most / 2 <= got["matched"] <= most and (name == "matching_greedy" or got["matched"] == most)


@pytest.mark.parametrize("name, n", [("scc_sizes_whole", 15), ("bfs_levels_whole", 15), ("sssp_multi_whole", 15)])
def test_every_user_takes_part(spark, name, n):
    got = queries.queries()[name](spark, SMALLEST).collect()
    found = {"scc_sizes_whole": lambda: sum(r["size"] * r["components"] for r in got), "bfs_levels_whole": lambda: len(got), "sssp_multi_whole": lambda: len({r["src"] for r in got})}
    assert found[name]() == n


def test_every_edge_takes_part(spark):
    q = queries.queries()
    edges = queries.GRAPHS["f"](spark, SMALLEST).count()
    assert sum(r["edges"] for r in q["partition_pairing_whole"](spark, SMALLEST).collect()) == edges
    assert max(r["internal"] for r in q["internal_edges_whole"](spark, SMALLEST).collect()) > edges // 3
    assert sum(r["count"] for r in q["matching_cover"](spark, SMALLEST).collect()) == q["matching_array_whole"](spark, SMALLEST).first()["matched"]
    assert q["msf_weight_by_component"](spark, SMALLEST).count() == 1
