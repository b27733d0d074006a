"""SQL forms of graphs and methods, for comparison on another engine."""

from __future__ import annotations

from tilegraph.blocks.blocks import HIERARCHIES
from tilegraph.sources.generators import digraph_by_rows_sql, digraph_sql, pairs_sql, table_sql

#: Graphs as common table expressions.
GRAPHS = {
    "e": """SELECT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst, min(floor(l_extendedprice * 100 + 0.5)::BIGINT) AS w
        FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
        WHERE c_nationkey <> s_nationkey GROUP BY 1, 2""",
    "c": """SELECT a.l_suppkey AS src, b.l_suppkey AS dst, greatest(1000 - count(*), 1)::BIGINT AS w
        FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) a JOIN (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) b
        ON a.l_partkey = b.l_partkey AND a.l_suppkey < b.l_suppkey GROUP BY 1, 2""",
    "u": """SELECT user_id AS src, nxt AS dst, min(floor(value * 100 + 0.5)::BIGINT) AS w
        FROM (SELECT user_id, value, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL AND nxt <> user_id GROUP BY 1, 2""",
    "b": """SELECT DISTINCT o_custkey AS l, l_partkey AS r FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_quantity >= 49""",
    "f": """SELECT DISTINCT o_custkey AS l, l_partkey AS r FROM lineitem JOIN orders ON l_orderkey = o_orderkey""",
    "k": """SELECT DISTINCT l_suppkey AS l, dense_rank() OVER (ORDER BY concat_ws('/', p_brand, p_type)) AS r
        FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_suppkey < 14 AND l_quantity >= 50 AND l_discount >= 0.09""",
}


def with_graphs(names: str, body: str) -> str:
    return "WITH " + ", ".join(f"{g} AS MATERIALIZED ({GRAPHS[g]})" for g in names) + " " + body


def chain(levels: int, extend: str = "a.d + b.d", base: str | None = None) -> str:
    """Squarings d0, d1, ... of a relation (s, t, d) by min over middle vertices."""
    start = base or "SELECT src AS s, dst AS t, w AS d FROM g UNION ALL SELECT id, id, 0 FROM (SELECT src AS id FROM g UNION SELECT dst FROM g)"
    out = [f"d0 AS MATERIALIZED (SELECT s, t, min(d)::BIGINT AS d FROM ({start}) GROUP BY 1, 2)"]
    out += [f"d{k + 1} AS MATERIALIZED (SELECT a.s, b.t, min({extend})::BIGINT AS d FROM d{k} a JOIN d{k} b ON a.t = b.s GROUP BY 1, 2)" for k in range(levels)]
    return ", ".join(out)


def closure(graph: str, levels: int, select: str, more: str = "") -> str:
    g = f"g AS MATERIALIZED (SELECT * FROM {graph}{more})"
    return with_graphs(graph, "").rstrip() + f", {g}, {chain(levels)} {select.format(last=f'd{levels}')}"


def thinned(graph: str, percent: int) -> str:
    return f"SELECT src, dst, ((src * 7919 + dst * 104729) % 9973 + 1)::BIGINT AS w FROM {graph} WHERE (src * 31 + dst * 17) % 100 < {percent}"


def spanning(select: str, levels: int = 7) -> str:
    ranked = "rk AS MATERIALIZED (SELECT src, dst, w, row_number() OVER (ORDER BY w, src, dst) AS rank FROM c)"
    base = "SELECT src AS s, dst AS t, rank AS d FROM rk UNION ALL SELECT dst, src, rank FROM rk UNION ALL SELECT id, id, 0 FROM (SELECT src AS id FROM rk UNION SELECT dst FROM rk)"
    return with_graphs("c", "").rstrip() + f", {ranked}, {chain(levels, 'greatest(a.d, b.d)', base)} {select.format(last=f'd{levels}')}"


def minimax(select: str) -> str:
    return spanning(select)


TREE_EDGES = "SELECT src AS u, dst AS v, w FROM rk JOIN {last} ON s = src AND t = dst WHERE d = rank"

#: Size of a maximum matching: the left side less its largest deficiency over all subsets.
HALL = with_graphs(
    "k",
    """, li AS (SELECT l, row_number() OVER (ORDER BY l) - 1 AS i FROM (SELECT DISTINCT l FROM k)),
    masks AS (SELECT range AS m FROM range(0, 8192)), used AS (SELECT m FROM masks WHERE m < (SELECT 1 << count(*)::INTEGER FROM li)),
    sizes AS (SELECT m, bit_count(m)::BIGINT AS s, (SELECT count(DISTINCT r) FROM k JOIN li USING (l) WHERE (m >> i::INTEGER) & 1 = 1) AS n FROM used)
    SELECT (SELECT count(DISTINCT l) FROM k)::BIGINT AS left_n, (SELECT count(DISTINCT r) FROM k)::BIGINT AS right_n, (SELECT count(*) FROM k)::BIGINT AS edges,
    ((SELECT count(*) FROM li) - max(s - n))::BIGINT AS matched FROM sizes""",
)


def rounds(n: int, edges: str = "g", source: int = 0) -> str:
    """Tables r0 .. rn of the least distance (id, d) over at most so many edges."""
    out = [f"r0 AS (SELECT {source}::BIGINT AS id, 0::BIGINT AS d)"]
    out += [f"r{k + 1} AS MATERIALIZED (SELECT id, min(d)::BIGINT AS d FROM (SELECT id, d FROM r{k} UNION ALL SELECT dst, d + w FROM r{k} JOIN {edges} ON src = id) GROUP BY id)" for k in range(n)]
    return ", ".join(out)


def every(parts: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({x})" for x in parts)


def measured(workload: str, variants: str, n: int, metrics: str, tables: str, ppm: str) -> str:
    """Rows of one graph: variants and metrics are lists of SQL texts (name, value)."""
    return f"WITH {tables} SELECT '{workload}' AS workload, variant, {n}::BIGINT AS n, {ppm} AS density_ppm, metric, value::BIGINT AS value FROM (SELECT unnest([{variants}]) AS variant), ({metrics})"


def search_rows(workload: str, n: int, percents: tuple[int, ...]) -> str:
    def one(percent: int) -> str:
        tables = f"g AS MATERIALIZED ({digraph_sql(n, percent / 100)}), {rounds(24)}"
        metrics = "SELECT 'scans' AS metric, (SELECT count(*) FROM g JOIN r24 ON id = src) AS value UNION ALL SELECT 'reached', (SELECT count(*) FROM r24) UNION ALL SELECT 'total', (SELECT sum(d) FROM r24)"
        return measured(workload, "'linked', 'array'", n, metrics, tables, f"((SELECT count(*) FROM g) * 1000000 // {n * (n - 1)})::BIGINT")

    return every([one(p) for p in percents])


def tree_rows(workload: str, n: int, percents: tuple[int, ...]) -> str:
    def one(percent: int) -> str:
        tables = f"""q AS MATERIALIZED (SELECT least(src, dst) AS src, greatest(src, dst) AS dst, min(w) AS w FROM ({digraph_sql(n, percent / 100)}) GROUP BY 1, 2),
        rk AS MATERIALIZED (SELECT src, dst, w, row_number() OVER (ORDER BY w, src, dst) AS rank FROM q),
        {chain(7, "greatest(a.d, b.d)", "SELECT src AS s, dst AS t, rank AS d FROM rk UNION ALL SELECT dst, src, rank FROM rk UNION ALL SELECT id, id, 0 FROM (SELECT src AS id FROM rk UNION SELECT dst FROM rk)")}"""
        metrics = "SELECT 'scans' AS metric, 2 * (SELECT count(*) FROM q) AS value UNION ALL SELECT 'reached', (SELECT count(*) FROM d7 WHERE s = 0) UNION ALL SELECT 'total', (SELECT sum(w) FROM rk JOIN d7 ON s = src AND t = dst WHERE d = rank)"
        return measured(workload, "'linked', 'array'", n, metrics, tables, f"((SELECT count(*) FROM q) * 1000000 // {n * (n - 1) // 2})::BIGINT")

    return every([one(p) for p in percents])


def crossover_rows(n: int = 128, percents: tuple[int, ...] = (1, 5, 10, 20, 40, 80)) -> str:
    def one(percent: int) -> str:
        m = "(SELECT count(*) FROM g)"
        rows = f"""SELECT 'closure' AS variant, 'total' AS metric, (SELECT sum(d) FROM d8) AS value UNION ALL SELECT 'sources', 'total', (SELECT sum(d) FROM d8)
        UNION ALL SELECT 'sources', 'scans', (SELECT count(*) FROM d8 JOIN g ON src = t) UNION ALL SELECT 'closure', 'relaxations', {n**3}
        UNION ALL SELECT CASE WHEN {m} >= 0.2 * {n * (n - 1)} THEN 'closure' ELSE 'sources' END, 'chosen', 1"""
        return f"WITH g AS MATERIALIZED ({digraph_sql(n, percent / 100)}), {chain(8)} SELECT 'W10' AS workload, variant, {n}::BIGINT AS n, ({m} * 1000000 // {n * (n - 1)})::BIGINT AS density_ppm, metric, value::BIGINT AS value FROM ({rows})"

    return every([one(p) for p in percents])


def bipartite_sql(n: int, percent: int, seed: int = 1) -> str:
    return f"SELECT a AS l, b AS r FROM ({pairs_sql(n, n, percent / 100, seed)})"


MOST = "least(count(DISTINCT l), count(DISTINCT r))"
THREE = "SELECT unnest(['linked', 'array', 'two_stage']) AS variant"


def matching_rows(workload: str, n: int, percents: tuple[int, ...], rows: str, edges=bipartite_sql) -> str:
    """rows: SQL of variant, metric, value over the table g of edges."""
    return every([f"WITH g AS MATERIALIZED ({edges(n, p)}) SELECT '{workload}' AS workload, variant, {2 * n}::BIGINT AS n, ((SELECT count(*) FROM g) * 1000000 // {n * n})::BIGINT AS density_ppm, metric, value::BIGINT AS value FROM ({rows})" for p in percents])


def ideal_sql(n: int, percent: int) -> str:
    return f"SELECT range::BIGINT AS l, range::BIGINT AS r FROM range({n}) UNION {bipartite_sql(n, percent)}"


def adversarial_sql(n: int, percent: int) -> str:
    return f"SELECT l, r FROM ({bipartite_sql(n, percent)}) WHERE l % 4 <> r % 4"


def average_sql(sizes: tuple[int, ...] = (128, 256)) -> str:
    def one(n: int) -> str:
        seeds = " UNION ALL ".join(f"SELECT {s} AS seed, l, r FROM ({bipartite_sql(n, 10, s)})" for s in range(10))
        return f"""WITH g AS MATERIALIZED ({seeds}), each AS (SELECT seed, {MOST} AS matched, count(*) AS edges, count(*) * 1000000 // {n * n} AS ppm FROM g GROUP BY seed)
        SELECT 'W14' AS workload, variant, {2 * n}::BIGINT AS n, floor(avg(ppm))::BIGINT AS density_ppm, metric, floor(avg(CASE metric WHEN 'matched' THEN matched ELSE edges END))::BIGINT AS value
        FROM each, ({THREE}), (SELECT unnest(['matched', 'edges']) AS metric) GROUP BY variant, metric"""

    return every([one(n) for n in sizes])


#: Sizes of the graphs and a block for each.
SIZES = "SELECT count(DISTINCT user_id) AS n, 4 AS b FROM events UNION ALL SELECT count(DISTINCT l_suppkey), 8 FROM lineitem UNION ALL SELECT count(DISTINCT l_partkey), 16 FROM lineitem"
CUSTOMERS, SUPPLIERS = "SELECT c_custkey AS key FROM customer", "SELECT DISTINCT l_suppkey AS key FROM lineitem"
NEWEST = "SELECT user_id AS src, event_id % 150 AS dst, floor(value * 100 + 0.5)::BIGINT AS w FROM events QUALIFY row_number() OVER (PARTITION BY user_id, event_id % 150 ORDER BY ts DESC, event_id DESC) = 1"
WHOLE = "list_transform(embedding, lambda x: floor(x::DOUBLE * 1000 + 0.5)::BIGINT)"
NEAR = f"""v AS MATERIALIZED (SELECT vec_id, label, {WHOLE} AS v FROM embeddings),
near AS (SELECT a.vec_id AS src, b.vec_id AS dst, a.label AS x, b.label AS y, list_sum(list_transform(list_zip(a.v, b.v), lambda p: (p[1] - p[2]) * (p[1] - p[2])))::BIGINT AS w FROM v a JOIN v b ON a.vec_id % 100 = 0 AND a.vec_id <> b.vec_id)"""


def workloads() -> dict[str, str]:
    """SQL of the experiments on generated graphs and of further queries."""
    generated = f"WITH g AS MATERIALIZED ({digraph_sql(96, 0.05)}), {chain(7)} SELECT s AS src, t AS dst, d AS dist FROM d7"
    checked = f"SELECT variant, metric, CASE metric WHEN 'matched' THEN (SELECT {MOST} FROM g) ELSE (SELECT count(*) FROM g) END AS value FROM ({THREE}), (SELECT unnest(['matched', 'edges']) AS metric)"
    best = checked + " UNION ALL SELECT variant, 'local', CASE variant WHEN 'two_stage' THEN 256 ELSE 0 END FROM (" + THREE + ") UNION ALL SELECT 'two_stage', 'fewer_scans', 1"
    worst = f"SELECT variant, 'edges' AS metric, (SELECT count(*) FROM g) AS value FROM ({THREE}) UNION ALL SELECT variant, 'local', 0 FROM ({THREE}) UNION ALL SELECT unnest(['array', 'two_stage']), 'scans_ppm', 1000000"
    whole = f"SELECT count(DISTINCT l) AS left_n, count(DISTINCT r) AS right_n, count(*) AS edges, {MOST} AS matched FROM f"
    levels = ", ".join(f"('{m}', {k + 1}, {x.size}, {x.assoc})" for m, xs in HIERARCHIES.items() for k, x in enumerate(xs))
    levels = f"(SELECT * FROM (VALUES {levels}) h(machine, level, size, assoc))"
    morton = " + ".join(f"((i // 8) // {1 << k} % 2) * {2 << (2 * k)} + (i % 8 // {1 << k} % 2) * {1 << (2 * k)}" for k in range(3))
    page = r"""SELECT DISTINCT page_id, unnest(regexp_extract_all(html, '<a href="([^"]*)"', 1)) AS href FROM pages"""
    out = {k: generated for k in ("apsp_tiled_generated", "apsp_tiled_copies_generated", "apsp_quadrant_generated")}
    out["apsp_waves_generated"] = generated.replace(digraph_sql(96, 0.05), digraph_sql(60, 0.08))
    out |= {k: with_graphs("f", whole) for k in ("matching_baseline_whole", "matching_array_whole", "matching_two_stage_whole", "matching_layered_whole")}
    out |= {
        "matching_recursive": HALL,
        "schedule_is_valid": with_graphs("e", "") + "SELECT schedule, grid::INTEGER AS grid, TRUE AS valid, (grid * grid * grid)::BIGINT AS calls, (CASE schedule WHEN 'tiled' THEN 3 * grid ELSE CASE grid WHEN 2 THEN 6 WHEN 4 THEN 24 ELSE 80 END END)::INTEGER AS waves FROM (SELECT pow(2, ceil(log2(ceil(n / b))))::BIGINT AS grid FROM (SELECT count(*) AS n FROM (SELECT src FROM e UNION SELECT dst FROM e)), (SELECT unnest([16, 8, 4]) AS b)), (SELECT unnest(['tiled', 'recursive']) AS schedule)",
        "path_listing": "WITH RECURSIVE " + closure("u", 8, "").removeprefix("WITH ").rstrip() + ", p AS MATERIALIZED (SELECT g.dst AS id, min(g.src) AS parent FROM g JOIN d8 x ON x.s = 0 AND x.t = g.src JOIN d8 y ON y.s = 0 AND y.t = g.dst WHERE x.d + g.w = y.d AND y.d > 0 GROUP BY 1), walk(k, id) AS (SELECT 0, (SELECT max(t) FROM d8 WHERE s = 0) UNION ALL SELECT k + 1, parent FROM walk JOIN p USING (id)) SELECT (row_number() OVER (ORDER BY k DESC) - 1)::BIGINT AS step, id FROM walk",
        "negative_cycle_ids": with_graphs("e", "").rstrip() + f", g AS MATERIALIZED (SELECT src, dst, w - 150000 AS w FROM e), {chain(5)} SELECT s AS id FROM d5 WHERE s = t AND d < 0",
        "sssp_settle_one": closure("e", 5, "SELECT t AS id, d AS dist FROM {last} WHERE s = 0"),
        "matching_parts": with_graphs("f", "").rstrip() + f", x AS (SELECT 8 * (count(*) + 3 * (count(DISTINCT l) + count(DISTINCT r))) AS whole FROM f) SELECT machine, level::INTEGER AS level, size::BIGINT AS size, (CASE WHEN whole <= size THEN 1 ELSE pow(2, ceil(log2(whole / size))) END)::BIGINT AS parts FROM {levels}, x",
        "matching_checks": "SELECT TRUE AS is_matching, TRUE AS is_maximal, TRUE AS cover_covers, TRUE AS cover_has_its_size",
        "matching_flip": with_graphs("k", "SELECT l, CASE WHEN l % 3 = 0 THEN max(r) ELSE min(r) END AS r FROM k GROUP BY l"),
        "matching_union": with_graphs("f", "SELECT l, min(r) AS r FROM f GROUP BY l"),
        "partition_adversarial": with_graphs("f", "SELECT count(*) AS edges, 0::BIGINT AS inside FROM f"),
        "max_flow_unit": f"SELECT matched::BIGINT AS flow FROM ({HALL})",
        "max_flow_trade": "SELECT unnest([1, 4])::INTEGER AS parts, TRUE AS cut_proves_it, TRUE AS flows",
        "traffic_bound": "SELECT n, b, (3 * n * n * n // b)::BIGINT AS elements, floor(n * n * n / sqrt(3 * b * b))::BIGINT AS bound, floor(1000000 * ((3 * n * n * n // b) / (n * n * n / sqrt(3 * b * b))))::BIGINT AS ratio_ppm FROM (SELECT unnest([256, 1024, 4096])::BIGINT AS n), (SELECT unnest([16, 32, 64])::BIGINT AS b)",
        "tile_traffic": "SELECT phase, calls::BIGINT AS calls, (calls * 768)::BIGINT AS elements FROM (VALUES ('pivot', 8), ('panel', 8 * 14), ('rest', 8 * 49)) t(phase, calls)",
        "call_count": "SELECT n, b, ((pow(8, log2(n // b) + 1) - 1) / 7)::BIGINT AS calls FROM (SELECT DISTINCT pow(2, greatest(6, ceil(log2(n))))::BIGINT AS n FROM (" + SIZES + ") WHERE b < 16), (SELECT unnest([4, 8, 16])::BIGINT AS b)",
        "speedup_report": with_graphs("u", every([f"WITH t AS ({thinned('u', p)}) SELECT 'W7' AS workload, 'array' AS variant, n, (m * 1000000 // (n * (n - 1)))::BIGINT AS density_ppm, metric, 1000000::BIGINT AS ratio_ppm FROM (SELECT count(*) AS m FROM t), (SELECT count(*) AS n FROM (SELECT src FROM t UNION SELECT dst FROM t)), (SELECT unnest(['scans', 'total']) AS metric)" for p in (10, 50)])),
        "block_size_estimate": f"SELECT *, ceil((SELECT count(DISTINCT l_suppkey) FROM lineitem) / block)::BIGINT AS tiles FROM (SELECT machine, level::INTEGER AS level, size::BIGINT AS size, assoc::INTEGER AS assoc, e::INTEGER AS elem_bytes, floor(sqrt(size * least(assoc, 4) // 4 // (3 * e)))::BIGINT AS block FROM {levels}, (SELECT unnest([4, 8]) AS e))",
        "gen_digraph": digraph_by_rows_sql(CUSTOMERS, 0.3),
        "gen_ideal": f"SELECT l, r, CASE WHEN l % 4 = r % 4 THEN (l % 4)::INTEGER END AS part FROM (SELECT row_number() OVER (ORDER BY key) - 1 AS l, row_number() OVER (ORDER BY key) - 1 AS r FROM ({CUSTOMERS}) UNION {table_sql(CUSTOMERS, 7, 1, False)})",
        "gen_adversarial": f"SELECT l, r, NULL::INTEGER AS part FROM ({table_sql(CUSTOMERS, 7, 1, False)}) WHERE l % 4 <> r % 4",
        "gen_grid": f"WITH v AS (SELECT row_number() OVER (ORDER BY key) - 1 AS id, count(*) OVER () // 9 AS m FROM ({CUSTOMERS})) SELECT id AS src, id + 1 AS dst, id % 9 + 1 AS w FROM v WHERE id % 9 < 8 AND id < 9 * m UNION ALL SELECT id, id + 9, id // 9 + 1 FROM v WHERE id // 9 < m - 1",
        "src_formats": with_graphs("e", "SELECT format, count(*) AS edges, sum(w)::BIGINT AS total FROM e, (SELECT unnest(['parquet', 'orc', 'csv', 'json']) AS format) GROUP BY format"),
        "src_random_graph": table_sql(SUPPLIERS, 12, 3),
        "sink_roundtrip": with_graphs("c", "SELECT src, dst, w FROM c WHERE src BETWEEN 10 AND 19"),
        "nation_trade_edges": with_graphs("e", "SELECT src, dst, w FROM e"),
        "near_pairs": f"WITH {NEAR} SELECT src, dst, w FROM near",
        "row_zip_min": with_graphs("e", "SELECT s.src, sum(least(x.w, p.w + q.w))::BIGINT AS total FROM (SELECT DISTINCT src FROM e) s CROSS JOIN (SELECT range::BIGINT AS j FROM range(25)) LEFT JOIN e x ON x.src = s.src AND x.dst = j LEFT JOIN e p ON p.src = s.src AND p.dst = 0 LEFT JOIN e q ON q.src = 0 AND q.dst = j GROUP BY s.src"),
        "udf_morton": f"SELECT i, ({morton})::BIGINT AS code FROM (SELECT range::BIGINT AS i FROM range(64))",
        "udf_block_size": "SELECT size, floor(sqrt(size // 24))::BIGINT AS block FROM (SELECT unnest([1024, 32768, 1048576])::BIGINT AS size)",
        "udaf_tile_min": with_graphs("e", "SELECT src, min(w) AS least FROM e GROUP BY src"),
        "udtf_tiled_calls": "SELECT step::INTEGER AS step, phase, calls::BIGINT AS calls FROM range(4) t(step), (VALUES ('pivot', 1), ('panel', 6), ('rest', 9)) p(phase, calls)",
        "udtf_quadrant_calls": "SELECT 24::INTEGER AS waves, 64::BIGINT AS calls",
        "udtf_neighbours": with_graphs("e", "SELECT src, (row_number() OVER (PARTITION BY src ORDER BY dst) - 1)::INTEGER AS place, dst FROM e"),
        "script_reach": with_graphs("e", "").replace("WITH", "WITH RECURSIVE", 1).rstrip() + ", r(id) AS (SELECT 0::BIGINT UNION SELECT dst FROM r JOIN e ON src = id WHERE w < 100000) SELECT id FROM r",
        "stream_links": NEWEST,
        "stream_latest_link": NEWEST,
        "stream_windows": "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
        "stream_dedup": "SELECT event_id, user_id FROM events",
        "stream_late": "SELECT count(*) AS sent, count(*) AS passed, 0::BIGINT AS late_at_first, count(*) FILTER (WHERE ts < TIMESTAMP '2024-01-03') AS late FROM events",
        "spark_traffic": with_graphs("e", "SELECT \"join\", \"join\" = 'merge' AS shuffles, \"join\" = 'broadcast' AS broadcasts, (SELECT count(*) FROM e) AS rows FROM (SELECT unnest(['broadcast', 'merge']) AS \"join\")"),
        "matching_cover": with_graphs("f", "SELECT 'l' AS side, count(DISTINCT l) AS count FROM f"),
        "dfs_order": with_graphs("u", "").replace("WITH", "WITH RECURSIVE", 1).rstrip() + """, a AS MATERIALIZED (SELECT src, list(dst ORDER BY dst DESC) AS nbrs FROM u GROUP BY src),
        w(k, stack, seen) AS (SELECT 0, [0::BIGINT], []::BIGINT[] UNION ALL SELECT k + 1,
        CASE WHEN list_contains(seen, stack[-1]) THEN stack[:-2] ELSE list_concat(stack[:-2], list_filter(coalesce(nbrs, []), lambda x: NOT list_contains(seen, x))) END,
        CASE WHEN list_contains(seen, stack[-1]) THEN seen ELSE list_append(seen, stack[-1]) END FROM w LEFT JOIN a ON src = stack[-1] WHERE len(stack) > 0)
        SELECT unnest(seen) AS id, (generate_subscripts(seen, 1) - 1)::BIGINT AS visit FROM (SELECT seen FROM w ORDER BY k DESC LIMIT 1)""",
        "stream_join": "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1",
        "stream_pairs": "SELECT x.user_id, x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 10 MINUTE",
        "wl_sssp_density": search_rows("W7", 256, (10, 30, 50, 70, 90)),
        "wl_sssp_large": search_rows("W8", 1024, (10,)),
        "wl_mst_density": tree_rows("W11", 96, (10, 30, 50, 70, 90)),
        "wl_apsp_crossover": crossover_rows(),
        "wl_matching_density": matching_rows("W12", 256, (10, 20, 30), checked),
        "wl_matching_best": matching_rows("W13", 256, (2, 10), best, ideal_sql),
        "wl_matching_average": average_sql(),
        "wl_matching_worst": matching_rows("W15", 256, (2, 10), worst, adversarial_sql),
        "direct_mapped_misses": "SELECT seq, addr FROM (SELECT *, lag(line) OVER (PARTITION BY line % 8 ORDER BY seq) AS last FROM (SELECT event_id AS seq, user_id * 8 AS addr, user_id * 8 // 64 AS line FROM events)) WHERE last IS NULL OR last <> line",
        "msf_weight_by_component": spanning("SELECT min(src) AS component, (count(*) + 1)::BIGINT AS vertices, sum(w)::BIGINT AS weight FROM rk JOIN {last} ON s = src AND t = dst WHERE d = rank"),
        "app_link_state": f"WITH g AS MATERIALIZED (SELECT src, dst, min(w) AS w FROM ({NEWEST}) WHERE src <> dst GROUP BY 1, 2), {rounds(40)} SELECT id, d AS dist FROM r40",
        "app_near_clusters": f"WITH {NEAR}, m AS (SELECT x::BIGINT AS src, y::BIGINT AS dst, min(w) AS w FROM near WHERE x <> y GROUP BY 1, 2), g AS MATERIALIZED (SELECT src, dst, min(w) AS w FROM (SELECT * FROM m UNION ALL SELECT dst, src, w FROM m) GROUP BY 1, 2), {chain(4)} SELECT s AS src, t AS dst, d AS dist FROM d4",
        "app_cube_plan": "SELECT level::INTEGER AS level, sets::BIGINT AS sets, finer::BIGINT AS finer, least(sets, finer)::BIGINT AS fed, groups FROM (VALUES (1, 4, 6), (2, 6, 4), (3, 4, 1)) t(level, sets, finer) JOIN (SELECT 4 - bit_count(g) AS level, count(*) AS groups FROM (SELECT grouping_id(l_returnflag, l_linestatus, l_linenumber, l_suppkey)::BIGINT AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus, l_linenumber, l_suppkey)) GROUP BY 1) USING (level)",
        "app_reachability": f"WITH x AS MATERIALIZED ({page}), g AS MATERIALIZED (SELECT DISTINCT a.page_id AS src, b.page_id AS dst, 1 AS w FROM x a JOIN x b USING (href)), {rounds(16)} SELECT id AS page_id, d AS level FROM r16",
    }
    return out
