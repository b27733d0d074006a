"""Registered queries of the graph methods, and their SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import partial

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph import flow, graph, oracles, workloads
from tilegraph.apsp import closure, kernels
from tilegraph.blocks import blocks
from tilegraph.functions import sql as functions
from tilegraph.layouts import layouts
from tilegraph.matching import match
from tilegraph.measure import cachesim
from tilegraph.mst import trees
from tilegraph.operators import surface
from tilegraph.paths import paths
from tilegraph.plans import report
from tilegraph.session import materialise, scratch_dir
from tilegraph.sources import edges as sources
from tilegraph.sources import formats, generators
from tilegraph.sources.tables import TABLES, load
from tilegraph.streaming import links

Query = Callable[[SparkSession, str], DataFrame]
NATIONS = 25
GRAPHS = {"e": sources.nation_trade, "c": sources.cosupply, "u": sources.user_transition, "b": lambda s, d: sources.customer_part(s, d, 49), "k": sources.supplier_brand_small, "f": sources.customer_part}


def apsp(how: str, b: int, **more) -> Query:
    return lambda spark, d: closure.close(materialise(sources.nation_trade(spark, d), "trade"), NATIONS, b, how, **more)


def chosen(name: str) -> Query:
    return lambda spark, d: closure.shortest(materialise(GRAPHS[name](spark, d), "edges"))


def by_sources(spark: SparkSession, d: str) -> DataFrame:
    e = materialise(sources.nation_trade(spark, d), "trade")
    return paths.all_pairs(e, graph.vertices(e))


def layout_agree(spark: SparkSession, d: str) -> DataFrame:
    return workloads.layouts_agree(spark, d, materialise(sources.nation_trade(spark, d), "trade"), NATIONS)


def apsp_choice(spark: SparkSession, d: str) -> DataFrame:
    rows = []
    for name in ("e", "u"):
        found = graph.density_ppm(GRAPHS[name](spark, d)).first()
        rows.append((name, found["n"], found["e"], found["density_ppm"], closure.choose(found["n"], found["e"])))
    return spark.createDataFrame(rows, "graph string, n long, e long, density_ppm long, method string")


def negative_cycle_ids(spark: SparkSession, d: str) -> DataFrame:
    e = sources.nation_trade(spark, d).withColumn("w", F.col("w") - 150_000)
    return closure.negative_cycles(closure.close(materialise(e, "edges"), NATIONS, 8, "tiled_local", base=8))


def path_listing(spark: SparkSession, d: str) -> DataFrame:
    """The path from user 0 to the one with the largest id, by smallest parents."""
    e = materialise(sources.user_transition(spark, d), "moves")
    dist = materialise(paths.single_source(e, 0), "dist")
    return paths.recover(dist, e, 0, dist.agg(F.max("id")).first()[0])


def schedules(spark: SparkSession, d: str) -> DataFrame:
    """For tiles of 16, 8 and 4 trading nations: whether each schedule's calls find their operands relaxed far enough, its calls and its rounds."""
    rows, n = [], graph.vertices(sources.nation_trade(spark, d)).count()
    for grid in (blocks.padded(n, b, "recursive") // b for b in (16, 8, 4)):
        tiled = [(t, l, r) for _, _, t, l, r in kernels.tiled_calls(grid)]
        for name, calls in (("tiled", tiled), ("recursive", list(kernels.quadrant_calls(grid, 1)))):
            rows.append((name, grid, kernels.versions_hold(calls, grid), len(calls), max(kernels.waves(calls))))
    return spark.createDataFrame(rows, "schedule string, grid int, valid boolean, calls long, waves int")


def reachability(spark: SparkSession, d: str, only: str = "true") -> DataFrame:
    e = materialise(sources.nation_trade(spark, d).filter(only).select("src", "dst", F.lit(0).cast("long").alias("w")), "links")
    return closure.close(e, NATIONS, 8, "tiled", semiring=kernels.OR_AND).select("src", "dst")


def bottleneck(spark: SparkSession, d: str, most_vertices: int = 2048) -> DataFrame:
    """The least possible highest rank on a way between two suppliers: a dense closure, of more vertices by the spanning forest, which holds such ways."""
    ranked = materialise(graph.rank_edges(sources.cosupply(spark, d)), "ranked")
    ids = materialise(graph.compact_ids(graph.vertices(ranked)), "ids")
    n = ids.count()
    if n > most_vertices:
        tree = materialise(trees.partitioned(ranked.select("src", "dst", F.col("rank").alias("w"))), "tree")
        return trees.minimax(tree).withColumnRenamed("w", "rank")
    e = graph.both_ways(ranked.select("src", "dst", F.col("rank").alias("w")))
    e = e.join(ids.select(F.col("id").alias("src"), F.col("idx").alias("a")), "src").join(ids.select(F.col("id").alias("dst"), F.col("idx").alias("b")), "dst")
    dense = materialise(e.select(F.col("a").cast("long").alias("src"), F.col("b").cast("long").alias("dst"), "w"), "dense")
    out = closure.close(dense, n, 32, "tiled", semiring=kernels.MIN_MAX).filter("src < dst")
    back = out.join(ids.select(F.col("idx").cast("long").alias("src"), F.col("id").alias("a")), "src").join(ids.select(F.col("idx").cast("long").alias("dst"), F.col("id").alias("b")), "dst")
    return back.select(F.col("a").alias("src"), F.col("b").alias("dst"), F.col("dist").alias("rank"))


def sssp(how: Callable, **more) -> Query:
    return lambda spark, d: how(materialise(sources.user_transition(spark, d), "moves"), 0, **more)


def sssp_parents(spark: SparkSession, d: str) -> DataFrame:
    e = materialise(sources.user_transition(spark, d), "moves")
    return paths.parents(e, materialise(paths.single_source(e, 0), "dist"))


def sssp_multi(spark: SparkSession, d: str, only: str = "true") -> DataFrame:
    e = materialise(sources.user_transition(spark, d), "moves")
    return paths.all_pairs(e, graph.vertices(e).filter(only))


def scc_sizes(spark: SparkSession, d: str, only: str = "true") -> DataFrame:
    e = materialise(sources.user_transition(spark, d).filter(only), "moves")
    return paths.strong_components(e).groupBy("component").count().groupBy(F.col("count").alias("size")).agg(F.count(F.lit(1)).alias("components"))


def bfs_levels(spark: SparkSession, d: str, only: str = "true") -> DataFrame:
    return paths.levels(materialise(sources.user_transition(spark, d).filter(only), "moves"), 0)


def mst(how: Callable, **more) -> Query:
    return lambda spark, d: how(materialise(sources.cosupply(spark, d), "supply"), **more)


def matched(make: Callable[[DataFrame], DataFrame], name: str = "k") -> Query:
    """Sizes of a graph's sides and of a matching: "f" is whole, "k" small enough for SQL to count every subset of a side."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        e = materialise(GRAPHS[name](spark, d), "bipartite")
        size = make(e).agg(F.count(F.lit(1)).alias("matched"))
        return e.agg(F.count_distinct("l").alias("left_n"), F.count_distinct("r").alias("right_n"), F.count(F.lit(1)).alias("edges")).crossJoin(size)

    return run


def repr_matrix(spark: SparkSession, d: str) -> DataFrame:
    m = layouts.matrix(sources.nation_trade(spark, d), NATIONS)
    return m.select("src", F.size("cells").alias("cells"), F.size(F.filter("cells", lambda x: x.isNotNull())).alias("deg"))


def repr_adjacency(spark: SparkSession, d: str) -> DataFrame:
    a = layouts.adjacency(sources.user_transition(spark, d))
    return a.select("src", "deg", F.aggregate("nbrs", F.lit(0).cast("long"), lambda x, y: x + y["w"]).alias("w_sum"), F.array_min(F.transform("nbrs", lambda x: x["dst"])).alias("dst_min"))


def repr_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    e = sources.nation_trade(spark, d)
    return layouts.from_adjacency(layouts.adjacency(layouts.from_matrix(layouts.matrix(e, NATIONS))))


def csr(spark: SparkSession, d: str) -> DataFrame:
    return layouts.offsets(sources.user_transition(spark, d)).select("src", "deg", F.col("offset").alias("offset_at"))


def layout_positions(spark: SparkSession, d: str) -> DataFrame:
    """Places of the tiles of four nations that trade has."""
    grid = sources.nation_trade(spark, d).select((F.col("src") / 4).cast("int").alias("br"), (F.col("dst") / 4).cast("int").alias("bc")).distinct()
    at = lambda name: blocks.position(F.col("br"), F.col("bc"), 8, name)
    return grid.select("br", "bc", at("row").alias("row_pos"), at("block").alias("block_pos"), at("morton").alias("morton_pos"))


def vertices_of(spark: SparkSession, d: str) -> tuple[int, int, int]:
    """Users of the events, suppliers and parts of the lines: sizes of the graphs."""
    users = load(spark, d, "events").agg(F.count_distinct("user_id")).first()[0]
    return (users, *load(spark, d, "lineitem").agg(F.count_distinct("l_suppkey"), F.count_distinct("l_partkey")).first())


def places(spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    """Places (id) of the customers, by key, and their number."""
    ids = materialise(graph.compact_ids(load(spark, d, "customer").select(F.col("c_custkey").alias("id"))).select(F.col("idx").cast("long").alias("id")), "places")
    return ids, ids.count()


def generated(make: Callable, draws: int) -> Query:
    """A graph with a vertex (or one on each side) for every customer, each with so many draws."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        ids, n = places(spark, d)
        return make(spark, n, generators.degree(draws, n), ids)

    return run


def generated_digraph(spark: SparkSession, d: str, density: float = 0.3) -> DataFrame:
    """A digraph with a vertex for every customer; its edges grow with the square of their number."""
    ids, n = places(spark, d)
    return generators.digraph_by_rows(ids, n, density)


def generated_grid(spark: SparkSession, d: str) -> DataFrame:
    """Customers in rows of nine; a last row that isn't full is left out."""
    ids, n = places(spark, d)
    return generators.grid(spark, n // 9, 9, ids)


def call_counts(spark: SparkSession, d: str) -> DataFrame:
    """Calls of the recursion over the users and over the suppliers, padded to powers of two."""
    sizes = sorted({1 << max(6, (n - 1).bit_length()) for n in vertices_of(spark, d)[:2]})
    return spark.createDataFrame([(n, b, cachesim.call_count(n, b)) for n in sizes for b in (4, 8, 16)], "n long, b long, calls long")


def padding_plan(spark: SparkSession, d: str) -> DataFrame:
    rows = [(s, n, b, p, p * p - n * n) for n, b in zip(vertices_of(spark, d), (4, 8, 16)) for s in ("tiled", "recursive") for p in (blocks.padded(n, b, s),)]
    return spark.createDataFrame(rows, "scheme string, n long, b long, n_padded long, extra_cells long")


def block_size_estimate(spark: SparkSession, d: str) -> DataFrame:
    """Blocks for each memory level, and how many of them cover a row of the suppliers' matrix."""
    n = vertices_of(spark, d)[1]
    sizes = [(m, k + 1, level.size, level.assoc, e, blocks.block_size(level.size, level.assoc, e)) for m, ls in blocks.HIERARCHIES.items() for k, level in enumerate(ls) for e in (4, 8)]
    return spark.createDataFrame([(*x, -(-n // x[-1])) for x in sizes], "machine string, level int, size long, assoc int, elem_bytes int, block long, tiles long")


def work(spark: SparkSession, d: str) -> DataFrame:
    rows = [(n, b, (n // b) ** 3, cachesim.call_count(n, b), cachesim.tile_traffic(n, b), cachesim.relaxations(n)) for n in (64, 256, 1024) for b in (8, 16, 32)]
    return spark.createDataFrame(rows, "n long, b long, tile_calls long, calls long, elements long, relaxations long")


def traffic(spark: SparkSession, d: str) -> DataFrame:
    """Elements that tiles move, the bound for the memory that holds three of them, and their ratio in millionths."""
    rows = [(n, b, cachesim.tile_traffic(n, b), int(cachesim.traffic_bound(n, 3 * b * b)), int(1_000_000 * cachesim.optimality_ratio(n, 3 * b * b, b))) for n in (256, 1024, 4096) for b in (16, 32, 64)]
    return spark.createDataFrame(rows, "n long, b long, elements long, bound long, ratio_ppm long")


def traffic_by_tile(spark: SparkSession, d: str) -> DataFrame:
    """Elements that each phase of the tiled schedule moves, from its call table."""
    functions.register(spark)
    return spark.sql("SELECT phase, count(*) AS calls, count(*) * 3 * 16 * 16 AS elements FROM tiled_calls(8) GROUP BY phase")


def speedup_report(spark: SparkSession, d: str) -> DataFrame:
    """Searches on tenths and halves of the users' moves: edges looked at and totals of linked lists over those of arrays."""
    moves = materialise(sources.user_transition(spark, d), "moves")
    rows = materialise(workloads.search_density("W7", False, None, (10, 50), lambda *at: sources.thin(moves, at[2]))(spark, d), "rows")
    return workloads.speedup(rows.filter("metric <> 'reached'"), "linked")


def matching_parts(spark: SparkSession, d: str) -> DataFrame:
    """Parts for each memory level, so that one fits it."""
    e = GRAPHS["f"](spark, d)
    found = e.agg(F.count_distinct("l").alias("l"), F.count_distinct("r").alias("r"), F.count(F.lit(1)).alias("e")).first()
    rows = [(m, k + 1, level.size, match.parts_for(level.size, found["l"] + found["r"], found["e"])) for m, levels in blocks.HIERARCHIES.items() for k, level in enumerate(levels)]
    return spark.createDataFrame(rows, "machine string, level int, size long, parts long")


def matching_checks(spark: SparkSession, d: str) -> DataFrame:
    """A maximum matching of whole graph f is one, is maximal, and a cover of its size proves that it is maximum."""
    e = materialise(GRAPHS["f"](spark, d), "bipartite")
    m = materialise(match.whole(e), "matching")
    covers = match.cover(e, m)
    open_edges = e.join(covers.filter("side = 'l'").select(F.col("id").alias("l")), "l", "left_anti").join(covers.filter("side = 'r'").select(F.col("id").alias("r")), "r", "left_anti")
    row = (match.is_matching(m), match.is_maximal(e, m), open_edges.isEmpty(), covers.count() == m.count())
    return spark.createDataFrame([row], "is_matching boolean, is_maximal boolean, cover_covers boolean, cover_has_its_size boolean")


def matching_flip(spark: SparkSession, d: str) -> DataFrame:
    """Cheapest partners with every third left vertex's swapped for its dearest."""
    e = materialise(GRAPHS["k"](spark, d), "bipartite")
    low, high = e.groupBy("l").agg(F.min("r").alias("r")), e.groupBy("l").agg(F.max("r").alias("r"))
    swapped = low.join(high.withColumnRenamed("r", "other"), "l").filter("l % 3 = 0 AND r <> other")
    return match.flip(low, swapped.select("l", "r").unionByName(swapped.select("l", F.col("other").alias("r"))))


def matching_union(spark: SparkSession, d: str) -> DataFrame:
    """Matchings of disjoint halves of the left side as one set of pairs."""
    e = GRAPHS["f"](spark, d)
    half = lambda k: e.filter(F.col("l") % 2 == k).groupBy("l").agg(F.min("r").alias("r"))
    return match.union_of(half(0), half(1))


def partition_adversarial(spark: SparkSession, d: str) -> DataFrame:
    parted = match.adversarial(GRAPHS["f"](spark, d))
    return parted.agg(F.count(F.lit(1)).alias("edges"), F.count("part").alias("inside"))


def max_flow_unit(spark: SparkSession, d: str) -> DataFrame:
    """Unit capacities from a source over both sides to a sink: the flow is the matching's size."""
    e = materialise(GRAPHS["k"](spark, d), "bipartite")
    one = F.lit(1).cast("long").alias("cap")
    left, right = F.col("l") * 2 + 2, F.col("r") * 2 + 3
    net = e.select(left.alias("src"), right.alias("dst"), one)
    net = net.unionByName(e.select(F.lit(0).cast("long").alias("src"), left.alias("dst"), one).distinct()).unionByName(e.select(right.alias("src"), F.lit(1).cast("long").alias("dst"), one).distinct())
    return flow.max_flow(net, 0, 1, parts=2).select("flow")


def max_flow_trade(spark: SparkSession, d: str) -> DataFrame:
    """Flow between two nations over trade capacities, with and without a first stage on parts, and the cut that proves it."""
    e = materialise(sources.nation_trade(spark, d).select("src", "dst", F.col("w").alias("cap")), "trade")
    out = None
    for parts in (1, 4):
        row = flow.max_flow(e, 0, 1, parts).select(F.lit(parts).alias("parts"), (F.col("flow") == F.col("cut")).alias("cut_proves_it"), (F.col("flow") > 0).alias("flows"))
        out = row if out is None else out.unionByName(row)
    return out


def relational(key: str) -> Query:
    names, text, _ = surface.QUERIES[key]

    def run(spark: SparkSession, d: str) -> DataFrame:
        for name in TABLES:
            if name in text:
                load(spark, d, name).createOrReplaceTempView(name)
        for g in names:
            GRAPHS[g](spark, d).createOrReplaceTempView(g)
        return spark.sql(text)

    return run


def direct_mapped(spark: SparkSession, d: str) -> DataFrame:
    """The label reads of all events in their order, eight bytes a user."""
    events = load(spark, d, "events").select(F.col("event_id").alias("seq"), (F.col("user_id") * 8).alias("addr"))
    return cachesim.direct_mapped(events, 512, 64)


def internal_edges(spark: SparkSession, d: str, name: str = "f") -> DataFrame:
    return match.pairing_sizes(materialise(GRAPHS[name](spark, d), "bipartite")).select(F.col("pairing").cast("long").alias("pairing"), "internal")


def app_reachability(spark: SparkSession, d: str) -> DataFrame:
    """Pages by the links between them and the addresses they name: breadth-first levels over pages and links from page 0.

    A page is an even vertex, an address an odd one, so a link that all pages have adds a row for each page.
    """
    links = materialise(sources.page_link(spark, d), "links")
    named = materialise(links.select("page_id", "href").join(graph.compact_names(links.select("href")), "href").select((F.col("page_id") * 2).alias("src"), (F.col("idx").cast("long") * 2 + 1).alias("dst"), F.lit(1).cast("long").alias("w")), "named")
    found = paths.levels(graph.both_ways(named), 0)
    return found.filter("id % 2 = 0").select((F.col("id") / 2).cast("long").alias("page_id"), (F.col("level") / 2).cast("long").alias("level"))


def app_link_state(spark: SparkSession, d: str) -> DataFrame:
    """Distances from router 0 over the newest cost of each link."""
    newest = links.newest(links.links(load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), 150))
    return paths.single_source(materialise(graph.normalise(newest), "links"), 0)


def app_near_clusters(spark: SparkSession, d: str) -> DataFrame:
    """Distances between classes of vectors: the least squared distance between two of their vectors, then the closure."""
    near = sources.near(spark, d).filter("src_label <> dst_label").groupBy(F.col("src_label").alias("src"), F.col("dst_label").alias("dst")).agg(F.min("w").alias("w"))
    e = materialise(graph.both_ways(near.select(F.col("src").cast("long"), F.col("dst").cast("long"), "w")).groupBy("src", "dst").agg(F.min("w").alias("w")), "near")
    n = (e.agg(F.max(F.greatest("src", "dst"))).first()[0] or 0) + 1
    return closure.close(e, n, 8, "tiled_local", base=8)


def app_cube_plan(spark: SparkSession, d: str) -> DataFrame:
    """Grouping sets of four columns of the lines, the groups that they make, and each set that a finer one can feed in sorted order, one for each finer one, by matching."""
    columns = ["l_returnflag", "l_linestatus", "l_linenumber", "l_suppkey"]
    rows = []
    for level in range(1, len(columns)):
        sets = [m for m in range(16) if bin(m).count("1") == level]
        finer = [m for m in range(16) if bin(m).count("1") == level + 1]
        rows += [(level, a, b) for a in sets for b in finer if a & b == a]
    e = spark.createDataFrame(rows, "level int, l long, r long")
    size = e.groupBy("level").agg(F.count_distinct("l").alias("sets"), F.count_distinct("r").alias("finer"))
    fed = e.groupBy("level").applyInPandas(lambda g: pd.DataFrame({"level": g["level"].iloc[:1], "fed": [len(match.local_matching(g["l"].to_numpy(), g["r"].to_numpy())[0])]}), "level int, fed long")
    made = load(spark, d, "lineitem").cube(*columns).agg((4 - F.bit_count(F.grouping_id())).alias("level")).groupBy("level").agg(F.count(F.lit(1)).alias("groups"))
    return size.join(fed, "level").join(made, "level")


def formats_agree(spark: SparkSession, d: str) -> DataFrame:
    """The edges of graph e written and read back in each format."""
    e, out = materialise(sources.nation_trade(spark, d), "trade"), None
    for kind in ("parquet", "orc", "csv", "json"):
        path = f"{scratch_dir(spark)}/tilegraph/formats-{uuid.uuid4().hex}"
        formats.write_edges(e, path, kind)
        row = formats.read_edges(spark, path, kind).agg(F.lit(kind).alias("format"), F.count(F.lit(1)).alias("edges"), F.sum("w").alias("total"))
        out = row if out is None else out.unionByName(row)
    return out


def sink_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    """Edges written in ranges of src, and the rows of one range read back."""
    path = f"{scratch_dir(spark)}/tilegraph/sink-{uuid.uuid4().hex}"
    formats.write_edges(sources.cosupply(spark, d), path, parts=4)
    return formats.read_edges(spark, path, "parquet").filter("src BETWEEN 10 AND 19")


def random_graph_source(spark: SparkSession, d: str) -> DataFrame:
    """A vertex for each supplier of the lines, with twelve draws."""
    generators.register(spark)
    n = vertices_of(spark, d)[1]
    return spark.read.format("randgraph").options(n=n, density=repr(generators.degree(12, n)), seed=3, parts=3).load()


def row_zip_min(spark: SparkSession, d: str) -> DataFrame:
    """Rows of the matrix relaxed through vertex 0, as arrays, and their totals."""
    m = layouts.matrix(sources.nation_trade(spark, d), NATIONS)
    pivot = m.filter("src = 0").select(F.col("cells").alias("pivot"))
    through = F.get("cells", F.lit(0))
    rows = m.crossJoin(F.broadcast(pivot)).select("src", F.zip_with("cells", "pivot", lambda a, b: F.least(a, through + b)).alias("cells"))  # one row against all
    return rows.select("src", F.aggregate(F.filter("cells", lambda x: x.isNotNull()), F.lit(0).cast("long"), lambda x, y: x + y).alias("total"))


def sql_function(text: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        functions.register(spark)
        return spark.sql(text)

    return run


def tile_min(spark: SparkSession, d: str) -> DataFrame:
    functions.register(spark)
    sources.nation_trade(spark, d).select("src", "dst", "w").createOrReplaceTempView("trade")
    return spark.sql("SELECT src, tile_min(array(w, w + dst)) AS least FROM trade GROUP BY src")


def neighbours(spark: SparkSession, d: str) -> DataFrame:
    """Neighbours of each vertex from its adjacency array, by a table function."""
    functions.register(spark)
    layouts.adjacency(sources.nation_trade(spark, d)).select("src", F.transform("nbrs", lambda x: x["dst"]).alias("ids")).createOrReplaceTempView("adjacent")
    return spark.sql("SELECT src, n.place, n.dst FROM adjacent, LATERAL neighbours(ids) n")


def script(spark: SparkSession, d: str) -> DataFrame:
    """Rounds of reachability from nation 0 as an SQL script with a loop."""
    reach = sources.nation_trade(spark, d).filter("w < 100000").select("src", "dst").collect()  # two ids of 25 nations: 600 rows at most
    spark.createDataFrame([tuple(r) for r in reach] or [(0, 0)], "src long, dst long").createOrReplaceTempView("cheap")
    return spark.sql(
        """BEGIN
        DECLARE reached ARRAY<BIGINT> DEFAULT array(0L);
        DECLARE held INT DEFAULT 0;
        WHILE held < size(reached) DO
            SET held = size(reached);
            SET reached = (SELECT array_sort(array_union(reached, coalesce(collect_set(dst), array()))) FROM cheap WHERE array_contains(reached, src));
        END WHILE;
        SELECT explode(reached) AS id;
        END"""
    )


def streamed(make: Callable[[DataFrame], DataFrame], mode: str, after: Callable[[DataFrame], DataFrame] = lambda df: df) -> Query:
    """Events as a file stream, run to its end; the rows that its sink got last."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        base = f"{scratch_dir(spark)}/tilegraph/stream-{uuid.uuid4().hex}"
        load(spark, d, "events").repartition(2).write.parquet(f"{base}/in")
        out = make(links.source(spark, f"{base}/in"))
        sink = lambda batch, epoch: batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{base}/out")
        out.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/ck").foreachBatch(sink).trigger(availableNow=True).start().awaitTermination()
        return after(spark.read.schema(out.schema).parquet(f"{base}/out"))

    return run


def late_rows(spark: SparkSession, d: str) -> DataFrame:
    """A stream whose second file is behind the watermark that the first one leaves: rows that pass, and rows that come too late."""
    base = f"{scratch_dir(spark)}/tilegraph/stream-{uuid.uuid4().hex}"
    events = load(spark, d, "events")
    again = events.filter("ts < TIMESTAMP_NTZ'2024-01-03 00:00:00'").withColumn("event_id", F.col("event_id") + 10_000_000)
    events.coalesce(1).write.mode("append").parquet(f"{base}/in")
    first = spark.read.parquet(f"{base}/in").count()
    query = links.run(links.once(links.source(spark, f"{base}/in")), f"{base}/out", f"{base}/ck")
    again.coalesce(1).write.mode("append").parquet(f"{base}/in")
    late = links.dropped(links.run(links.once(links.source(spark, f"{base}/in")), f"{base}/out", f"{base}/ck"))
    passed = spark.read.parquet(f"{base}/out").count()
    return spark.createDataFrame([(first, passed, links.dropped(query), late)], "sent long, passed long, late_at_first long, late long")


def spark_traffic(spark: SparkSession, d: str) -> DataFrame:
    """Whether a join's plan moves rows between tasks, from the metrics of its run: hash or merge join, and one side sent to every task."""
    e = materialise(sources.nation_trade(spark, d), "trade")
    names = load(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("src"), "n_name")
    rows = [("broadcast", report.moved(e.join(F.broadcast(names), "src"))), ("merge", report.moved(e.join(names.hint("merge"), "src")))]
    return spark.createDataFrame([(name, found["shuffled"] > 0, found["broadcast"] > 0, found["rows"]) for name, found in rows], "join string, shuffles boolean, broadcasts boolean, rows long")


def enriched(spark: SparkSession, d: str) -> DataFrame:
    """A stream of events joined to a table that stands still: events of each market segment."""
    customers = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return streamed(lambda e: e.join(customers, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "complete")(spark, d)


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {
        "apsp_tiled": apsp("tiled", 8),
        "apsp_two_level": apsp("tiled", 8, inner=4),
        "apsp_rowwise": lambda s, d: closure.rowwise(materialise(sources.nation_trade(s, d), "trade"), NATIONS),
        "apsp_relational": lambda s, d: closure.relational(materialise(sources.nation_trade(s, d), "trade"), NATIONS),
        "apsp_quadrant_full": apsp("quadrant", 8, base=1),
        "apsp_quadrant_tuned": apsp("quadrant", 8, base=8),
        "apsp_quadrant_waves": apsp("waves", 16),
        "apsp_by_sources": by_sources,
        "apsp_layout_agree": layout_agree,
        "apsp_choice": apsp_choice,
        "reachability": partial(reachability, only="w < 150000"),
        "reachability_whole": reachability,
        "bottleneck_paths": bottleneck,
        "sssp_local": sssp(paths.single_source),
        "sssp_linked": sssp(paths.single_source, kind="linked"),
        "sssp_matrix": sssp(paths.single_source, kind="matrix"),
        "sssp_indexed_heap": sssp(paths.single_source, queue="indexed"),
        "sssp_scan_queue": sssp(paths.single_source, queue="scan"),
        "sssp_bucketed": sssp(paths.bucketed),
        "sssp_bellman_ford": sssp(paths.bellman_ford),
        "sssp_multi": partial(sssp_multi, only="id < 10"),
        "sssp_multi_whole": sssp_multi,
        "sssp_parents": sssp_parents,
        "bfs_levels": partial(bfs_levels, only="w % 10 = 0 OR src = 0"),
        "bfs_levels_whole": bfs_levels,
        "scc_sizes": partial(scc_sizes, only="w % 40 = 0"),
        "scc_sizes_whole": scc_sizes,
        "dfs_order": lambda s, d: paths.depth_first(sources.user_transition(s, d), 0),
        "mst_prim": mst(trees.prim),
        "mst_prim_linked": mst(trees.prim, kind="linked"),
        "mst_prim_matrix": mst(trees.prim, kind="matrix"),
        "mst_boruvka": mst(trees.boruvka),
        "mst_partitioned": mst(trees.partitioned),
        "msf_weight_by_component": lambda s, d: trees.forest_by_component(materialise(sources.cosupply(s, d), "supply")),
        "matching_baseline": matched(lambda e: match.whole(e, linked=True)),
        "matching_array": matched(match.whole),
        "matching_two_stage": matched(lambda e: match.two_stage(match.pairing(e))),
        "matching_layered": matched(match.layered),
        "matching_baseline_whole": matched(lambda e: match.whole(e, linked=True), "f"),
        "matching_array_whole": matched(match.whole, "f"),
        "matching_two_stage_whole": matched(lambda e: match.two_stage(match.pairing(e)), "f"),
        "matching_layered_whole": matched(match.layered, "f"),
        "matching_greedy": matched(match.greedy, "f"),
        "matching_local_size": lambda s, d: match.local_stage(match.pairing(materialise(GRAPHS["f"](s, d), "bipartite"))).agg(F.count(F.lit(1)).alias("matched")),
        "matching_cover": lambda s, d: (lambda e: match.cover(e, materialise(match.whole(e), "matching")).groupBy("side").count())(materialise(GRAPHS["f"](s, d), "bipartite")),
        "partition_pairing": lambda s, d: match.pair_counts(GRAPHS["b"](s, d)),
        "partition_pairing_whole": lambda s, d: match.pair_counts(GRAPHS["f"](s, d)),
        "internal_edges": partial(internal_edges, name="b"),
        "internal_edges_whole": internal_edges,
        "repr_matrix": repr_matrix,
        "repr_adjacency": repr_adjacency,
        "repr_edge_rows": lambda s, d: layouts.edge_rows(sources.nation_trade(s, d)),
        "repr_roundtrip": repr_roundtrip,
        "repr_size": lambda s, d: layouts.sizes(sources.nation_trade(s, d), NATIONS),
        "repr_csr": csr,
        "csr_offsets": csr,
        "edge_rank": lambda s, d: graph.rank_edges(sources.cosupply(s, d)),
        "vertex_quarters": lambda s, d: graph.tiles_of(GRAPHS["b"](s, d).select("l").distinct(), "l", 4, "quarter"),
        "edges_normalised": lambda s, d: graph.normalise(sources.user_transition(s, d), directed=False),
        "layout_positions": layout_positions,
        "padding_plan": padding_plan,
        "block_size_estimate": block_size_estimate,
        "work_count": work,
        "direct_mapped_misses": direct_mapped,
        "apsp_by_choice": chosen("e"),
        "apsp_by_choice_sparse": chosen("u"),
        "apsp_baseline_local": apsp("baseline", 8),
        "apsp_tiled_generated": workloads.generated_closure("tiled", 12),
        "apsp_tiled_copies_generated": workloads.generated_closure("tiled", 24, panel_bytes=0),
        "apsp_waves_generated": workloads.generated_closure("waves", 15, 60, 8),
        "apsp_quadrant_generated": workloads.generated_closure("quadrant", 12, base=12, layout="morton"),
        "schedule_is_valid": schedules,
        "path_listing": path_listing,
        "negative_cycle_ids": negative_cycle_ids,
        "sssp_settle_one": lambda s, d: paths.settle_one(materialise(sources.nation_trade(s, d), "trade"), 0),
        "matching_recursive": matched(lambda e: match.two_stage(match.pairing(e, 2))),
        "matching_parts": matching_parts,
        "matching_checks": matching_checks,
        "matching_flip": matching_flip,
        "matching_union": matching_union,
        "partition_adversarial": partition_adversarial,
        "max_flow_unit": max_flow_unit,
        "max_flow_trade": max_flow_trade,
        "traffic_bound": traffic,
        "tile_traffic": traffic_by_tile,
        "call_count": call_counts,
        "speedup_report": speedup_report,
        "block_search": workloads.block_search,
        "gen_digraph": generated_digraph,
        "gen_ideal": generated(lambda s, n, share, ids: generators.bipartite_ideal(s, n, 4, share, ids=ids), 7),
        "gen_adversarial": generated(lambda s, n, share, ids: generators.bipartite_adversarial(s, n, 4, share, ids=ids), 7),
        "gen_grid": generated_grid,
        "src_formats": formats_agree,
        "src_random_graph": random_graph_source,
        "sink_roundtrip": sink_roundtrip,
        "nation_trade_edges": sources.nation_trade,
        "near_pairs": lambda s, d: sources.near(s, d).select("src", "dst", "w"),
        "row_zip_min": row_zip_min,
        "udf_morton": sql_function("SELECT id AS i, morton_code(id DIV 8, id % 8) AS code FROM range(64)"),
        "udf_block_size": sql_function("SELECT s.size, block_size(s.size, 4, 8) AS block FROM VALUES (1024L), (32768L), (1048576L) s(size)"),
        "udaf_tile_min": tile_min,
        "udtf_tiled_calls": sql_function("SELECT step, phase, count(*) AS calls FROM tiled_calls(4) GROUP BY step, phase"),
        "udtf_quadrant_calls": sql_function("SELECT max(wave) AS waves, count(*) AS calls FROM quadrant_calls(4)"),
        "udtf_neighbours": neighbours,
        "script_reach": script,
        "stream_links": streamed(lambda e: links.newest(links.links(e, 150)), "complete"),
        "stream_windows": streamed(lambda e: links.windowed(e, size="1 day"), "complete"),
        "stream_dedup": streamed(lambda e: links.once(e.unionByName(e)).select("event_id", "user_id"), "append"),
        "stream_latest_link": streamed(lambda e: links.latest(links.links(e, 150)), "update", links.last_of),
        "stream_join": enriched,
        "stream_late": late_rows,
        "spark_traffic": spark_traffic,
        "stream_pairs": streamed(links.paired, "append"),
        "wl_closure_recursive_cache": workloads.closure_misses("W1", [("baseline", "baseline", 64, "row"), ("recursive", "quadrant", 8, "morton")]),
        "wl_closure_speedup": workloads.timed_closures,
        "wl_closure_tiled_cache": workloads.closure_misses("W4", [("baseline", "baseline", 64, "row"), ("tiled", "tiled", 8, "block")]),
        "wl_layout_row_vs_block": workloads.closure_misses("W3", [("row_8", "tiled", 8, "row"), ("block_8", "tiled", 8, "block"), ("block_16", "tiled", 16, "block")]),
        "wl_layout_grid": workloads.closure_misses("W5", [(f"{h}_{x}", h, 8, x) for h in ("tiled", "quadrant") for x in ("block", "morton")]),
        "wl_base_case": workloads.closure_misses("W6", [(f"base_{b}", "quadrant", b, "morton") for b in (1, 2, 4, 8, 16)]),
        "wl_sssp_cache": workloads.search_misses("W9", False),
        "wl_mst_cache": workloads.search_misses("W11", True),
        "wl_sssp_density": workloads.search_density("W7", False, 256, (10, 30, 50, 70, 90)),
        "wl_sssp_large": workloads.search_density("W8", False, 1024, (10,)),
        "wl_mst_density": workloads.search_density("W11", True, 96, (10, 30, 50, 70, 90)),
        "wl_apsp_crossover": workloads.crossover(),
        "wl_matching_density": workloads.matching_density("W12", workloads.CHECKED),
        "wl_matching_best": workloads.matching_planted("W13", False, ("matched", "edges", "local", "fewer_scans")),
        "wl_matching_average": workloads.matching_average("W14", workloads.CHECKED),
        "wl_matching_worst": workloads.matching_planted("W15", True, ("edges", "local", "scans_ppm")),
        "wl_matching_scans": workloads.matching_average("W14", ("scans", "scans_ppm", "local")),
        "wl_matching_cache": workloads.matching_misses("W16"),
        "app_link_state": app_link_state,
        "app_near_clusters": app_near_clusters,
        "app_cube_plan": app_cube_plan,
        "app_reachability": app_reachability,
    }
    return {key: relational(key) for key in surface.QUERIES} | out


def oracle_sql() -> dict[str, str]:
    o = oracles
    trade = o.closure("e", 5, "SELECT s AS src, t AS dst, d AS dist FROM {last}")
    user = o.closure("u", 8, "SELECT t AS id, d AS dist FROM {last} WHERE s = 0")
    tree = o.spanning(o.TREE_EDGES)
    quarter = lambda c: f"(((({c}::HUGEINT * 2654435761) >> 7) % 4)::BIGINT)"
    quarters = f"q AS (SELECT {quarter('l')} AS ql, {quarter('r')} AS qr FROM b)"
    every = quarters.replace("FROM b)", "FROM f)")
    out = {k: trade for k in ("apsp_tiled", "apsp_two_level", "apsp_rowwise", "apsp_relational", "apsp_quadrant_full", "apsp_quadrant_tuned", "apsp_quadrant_waves", "apsp_by_sources")}
    out |= {k: user for k in ("sssp_local", "sssp_linked", "sssp_matrix", "sssp_indexed_heap", "sssp_scan_queue", "sssp_bucketed", "sssp_bellman_ford")}
    out |= {k: tree for k in ("mst_prim", "mst_prim_linked", "mst_prim_matrix", "mst_boruvka", "mst_partitioned")}
    out |= {k: o.HALL for k in ("matching_baseline", "matching_array", "matching_two_stage", "matching_layered")}
    out |= {
        "apsp_layout_agree": o.closure("e", 5, "SELECT method, layout, count(*) AS cells, sum(d)::BIGINT AS total FROM {last}, (SELECT unnest(['row', 'block', 'morton']) AS layout), (SELECT unnest(['tiled', 'quadrant']) AS method) GROUP BY method, layout"),
        "apsp_by_choice": trade,
        "apsp_baseline_local": trade,
        "apsp_by_choice_sparse": o.closure("u", 8, "SELECT s AS src, t AS dst, d AS dist FROM {last}"),
        "apsp_choice": o.with_graphs("eu", "SELECT *, CASE WHEN density_ppm >= 200000 THEN 'closure' ELSE 'sources' END AS method FROM (" + " UNION ALL ".join(f"SELECT '{g}' AS graph, n, m AS e, floor(m * 1000000 / (n * (n - 1)))::BIGINT AS density_ppm FROM (SELECT count(*) AS n FROM (SELECT src FROM {g} UNION SELECT dst FROM {g})), (SELECT count(*) AS m FROM {g})" for g in "eu") + ")"),
        "reachability": o.closure("e", 5, "SELECT s AS src, t AS dst FROM {last}", " WHERE w < 150000"),
        "bottleneck_paths": o.minimax("SELECT s AS src, t AS dst, d AS rank FROM {last} WHERE s < t"),
        "sssp_multi": o.closure("u", 8, "SELECT s AS src, t AS dst, d AS dist FROM {last} WHERE s < 10"),
        "sssp_parents": o.closure("u", 8, "SELECT g.dst AS id, min(g.src) AS parent FROM g JOIN {last} x ON x.s = 0 AND x.t = g.src JOIN {last} y ON y.s = 0 AND y.t = g.dst WHERE x.d + g.w = y.d AND y.d > 0 GROUP BY 1"),
        "bfs_levels": o.with_graphs("u", "").rstrip() + f", g AS MATERIALIZED (SELECT src, dst, 1 AS w FROM u WHERE w % 10 = 0 OR src = 0), {o.chain(8)} SELECT t AS id, d AS level FROM d8 WHERE s = 0",
        "scc_sizes": o.with_graphs("u", "").rstrip() + f", g AS MATERIALIZED (SELECT src, dst, 1 AS w FROM u WHERE w % 40 = 0), {o.chain(8)} SELECT n AS size, count(*) AS components FROM (SELECT c, count(*) AS n FROM (SELECT a.s, min(a.t) AS c FROM d8 a JOIN d8 b ON a.s = b.t AND a.t = b.s GROUP BY a.s) GROUP BY c) GROUP BY n",
        "partition_pairing": o.with_graphs("b", "").rstrip() + f", {quarters} SELECT least(ql, qr)::INTEGER AS part_a, greatest(ql, qr)::INTEGER AS part_b, count(*) AS edges FROM q GROUP BY 1, 2",
        "internal_edges": o.with_graphs("b", "").rstrip() + f", {quarters}, p AS (SELECT unnest([0, 1, 2]) AS pairing, unnest([1, 2, 3]) AS mate) SELECT pairing::BIGINT AS pairing, count(*) FILTER (WHERE ((ql IN (0, mate)) = (qr IN (0, mate)))) AS internal FROM q, p GROUP BY 1",
        "reachability_whole": o.closure("e", 5, "SELECT s AS src, t AS dst FROM {last}"),
        "sssp_multi_whole": o.closure("u", 8, "SELECT s AS src, t AS dst, d AS dist FROM {last}"),
        "bfs_levels_whole": o.with_graphs("u", "").rstrip() + f", g AS MATERIALIZED (SELECT src, dst, 1 AS w FROM u), {o.chain(8)} SELECT t AS id, d AS level FROM d8 WHERE s = 0",
        "scc_sizes_whole": o.with_graphs("u", "").rstrip() + f", g AS MATERIALIZED (SELECT src, dst, 1 AS w FROM u), {o.chain(8)} SELECT n AS size, count(*) AS components FROM (SELECT c, count(*) AS n FROM (SELECT a.s, min(a.t) AS c FROM d8 a JOIN d8 b ON a.s = b.t AND a.t = b.s GROUP BY a.s) GROUP BY c) GROUP BY n",
        "partition_pairing_whole": o.with_graphs("f", "").rstrip() + f", {every} SELECT least(ql, qr)::INTEGER AS part_a, greatest(ql, qr)::INTEGER AS part_b, count(*) AS edges FROM q GROUP BY 1, 2",
        "internal_edges_whole": o.with_graphs("f", "").rstrip() + f", {every}, p AS (SELECT unnest([0, 1, 2]) AS pairing, unnest([1, 2, 3]) AS mate) SELECT pairing::BIGINT AS pairing, count(*) FILTER (WHERE ((ql IN (0, mate)) = (qr IN (0, mate)))) AS internal FROM q, p GROUP BY 1",
        "repr_matrix": o.with_graphs("e", "SELECT src, 25 AS cells, count(*)::INTEGER AS deg FROM e GROUP BY src"),
        "repr_adjacency": o.with_graphs("u", "SELECT src, count(*)::INTEGER AS deg, sum(w)::BIGINT AS w_sum, min(dst) AS dst_min FROM u GROUP BY src"),
        "repr_edge_rows": o.with_graphs("e", "SELECT src, dst, w FROM e"),
        "repr_roundtrip": o.with_graphs("e", "SELECT src, dst, w FROM e"),
        "repr_size": o.with_graphs("e", "SELECT unnest(['matrix', 'list', 'array']) AS representation, unnest([625, 25 + 3 * m, 26 + 2 * m])::BIGINT AS words FROM (SELECT count(*) AS m FROM e)"),
        "repr_csr": o.with_graphs("u", "SELECT src, deg, (sum(deg) OVER (ORDER BY src) - deg)::BIGINT AS offset_at FROM (SELECT src, count(*) AS deg FROM u GROUP BY src)"),
        "edges_normalised": o.with_graphs("u", "SELECT least(src, dst) AS src, greatest(src, dst) AS dst, min(w) AS w FROM u GROUP BY 1, 2"),
        "layout_positions": o.with_graphs("e", "") + "SELECT br::INTEGER AS br, bc::INTEGER AS bc, br::BIGINT AS row_pos, (br * 8 + bc)::BIGINT AS block_pos, ((br & 1) * 2 + (br & 2) * 4 + (br & 4) * 8 + (bc & 1) + (bc & 2) * 2 + (bc & 4) * 4)::BIGINT AS morton_pos FROM (SELECT DISTINCT src // 4 AS br, dst // 4 AS bc FROM e)",
        "padding_plan": "SELECT scheme, n, b, p AS n_padded, p * p - n * n AS extra_cells FROM (SELECT scheme, n::BIGINT AS n, b::BIGINT AS b, (b * CASE scheme WHEN 'tiled' THEN ceil(n / b) ELSE pow(2, ceil(log2(ceil(n / b)))) END)::BIGINT AS p FROM (" + o.SIZES + "), (SELECT unnest(['tiled', 'recursive']) AS scheme))",
        "work_count": "SELECT n::BIGINT AS n, b::BIGINT AS b, ((n // b) * (n // b) * (n // b))::BIGINT AS tile_calls, ((pow(8, log2(n // b) + 1) - 1) / 7)::BIGINT AS calls, (3 * n * n * n // b)::BIGINT AS elements, (n * n * n)::BIGINT AS relaxations FROM (SELECT unnest([64, 256, 1024])::BIGINT AS n), (SELECT unnest([8, 16, 32])::BIGINT AS b)",
    }
    out |= oracles.workloads()
    for key, (names, text, other) in surface.QUERIES.items():
        out[key] = o.with_graphs(names, other or text) if names else (other or text)
    return out
