"""DuckDB answers for the query catalogue, written in another form than the queries wherever there is one."""

from __future__ import annotations

from .catalog import BLOCK, BOX, HI, LO, R_A, R_B, SMALL_BOX, TILE_WIDTH

ORACLES: dict[str, str] = {}

POINTS = {
    "lineitem": "SELECT ((l_orderkey*8+l_linenumber)*32768+l_partkey)*1024+l_suppkey AS oid, CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))*65536//2560 AS BIGINT) AS x, CAST(round(l_extendedprice*100) AS BIGINT)*65536//10500000 AS y FROM lineitem",
    "events": "SELECT event_id AS oid, CAST(date_diff('second', TIMESTAMP '2024-01-01', ts)*65536//2592000 AS BIGINT) AS x, least(65535, CAST(round(value*100) AS BIGINT)) AS y FROM events",
    "orders": "SELECT o_orderkey AS oid, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))*65536//2560 AS BIGINT) AS x, CAST(round(o_totalprice*100) AS BIGINT)*65536//50000000 AS y FROM orders",
    "embeddings": "SELECT vec_id AS oid, CAST(floor((CAST(embedding[1] AS DOUBLE)+1)*32768) AS BIGINT) AS x, CAST(floor((CAST(embedding[2] AS DOUBLE)+1)*32768) AS BIGINT) AS y FROM embeddings",
    "customer": "SELECT c_custkey AS oid, CAST(c_nationkey AS BIGINT)*65536//25 AS x, (CAST(round(c_acctbal*100) AS BIGINT)+100000)*65536//1100000 AS y FROM customer",
    "supplier": "SELECT s_suppkey AS oid, CAST(s_nationkey AS BIGINT)*65536//25 AS x, (CAST(round(s_acctbal*100) AS BIGINT)+100000)*65536//1100000 AS y FROM supplier",
}
Z = "CAST(list_sum(list_transform(range(16), lambda b: ((x >> b) & 1) * (1::BIGINT << (2*b)::INT) + ((y >> b) & 1) * (2::BIGINT << (2*b)::INT))) AS BIGINT)"
CODES = {
    "z": Z,
    # Rank in the Gray order: bit k is the parity of the bits from k up.
    "gray": f"list_sum(list_transform(range(32), lambda k: (bit_count(({Z}) >> k::INT) % 2) * (1::BIGINT << k::INT)))::BIGINT",
    "sweep": "x*65536+y",
    "snake": "x*65536+CASE WHEN x % 2 = 1 THEN 65535-y ELSE y END",
}
HILBERT = """hs AS (SELECT oid, x AS x0, y AS y0, x, y, 0::BIGINT AS d, 32768::BIGINT AS s FROM p
 UNION ALL SELECT oid, x0, y0,
  CASE WHEN (y & s) = 0 THEN CASE WHEN (x & s) > 0 THEN 65535 - y ELSE y END ELSE x END,
  CASE WHEN (y & s) = 0 THEN CASE WHEN (x & s) > 0 THEN 65535 - x ELSE x END ELSE y END,
  d + s * s * xor(CASE WHEN (x & s) > 0 THEN 3 ELSE 0 END, CASE WHEN (y & s) > 0 THEN 1 ELSE 0 END), s // 2 FROM hs WHERE s > 0)"""
SAMPLED = "((oid % 2147483647) * 1103515245) % 2147483647 < {}"


def coded(view: str, curve: str = "z") -> str:
    """CTE c(oid, x, y, z)."""
    if curve == "hilbert":
        return f"p AS ({POINTS[view]}), {HILBERT}, c AS (SELECT oid, x0 AS x, y0 AS y, d AS z FROM hs WHERE s = 0)"
    return f"p AS ({POINTS[view]}), c AS (SELECT oid, x, y, {CODES[curve]} AS z FROM p)"


def splitters(r: int, rate: float = 0.03, stride: str = "proportional") -> str:
    """CTEs s(z, n, l) and sp(k, z): the sample's ranks and the splitters."""
    pick = "WHERE " + SAMPLED.format(int(rate * 2147483647)) if rate < 1 else ""
    rank = f"greatest(1, k*(SELECT max(l) FROM s)//{r})" if stride == "proportional" else f"least((SELECT max(l) FROM s), k*greatest(1, (SELECT max(l) FROM s)//{r}))"
    return f"s AS (SELECT z, row_number() OVER (ORDER BY z, oid) AS n, count(*) OVER () AS l FROM c {pick}), sp AS (SELECT k::INT AS k, s.z FROM range(1, {r}) t(k) JOIN s ON s.n = {rank})"


def assigned(view: str, r: int, curve: str = "z", rate: float = 0.03) -> str:
    """... and a(oid, x, y, z, f)."""
    return f"{coded(view, curve)}, {splitters(r, rate)}, ends AS (SELECT list(z ORDER BY z) AS zs FROM sp), a AS (SELECT oid, x, y, z, (1 + coalesce(len(list_filter((SELECT zs FROM ends), lambda q: q < z)), 0))::INT AS f FROM c)"


def balance(r: int) -> str:
    """Over a: the balance row."""
    return f"""SELECT {r}::INT AS r, count(*)::BIGINT AS parts, ({r} - count(*))::BIGINT AS empty_parts, sum(n)::BIGINT AS total, min(n)::BIGINT AS least, max(n)::BIGINT AS most,
 round(stddev_pop(n), 6) AS stdev, round(stddev_pop(n) / avg(n), 6) AS stdev_over_mean FROM (SELECT f, count(*) AS n FROM a GROUP BY f)"""


BOXES = "b AS (SELECT f, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax FROM a GROUP BY f)"
AREA = "(SELECT sum(((xmax-xmin)*(ymax-ymin))::HUGEINT) FROM b)::DECIMAL(38,0)"
OVERLAP = """(SELECT coalesce(sum((least(p.xmax,q.xmax)-greatest(p.xmin,q.xmin))::HUGEINT*(least(p.ymax,q.ymax)-greatest(p.ymin,q.ymin))), 0) FROM b p JOIN b q ON p.f < q.f
 AND least(p.xmax,q.xmax) > greatest(p.xmin,q.xmin) AND least(p.ymax,q.ymax) > greatest(p.ymin,q.ymin))::DECIMAL(38,0)"""


def top(r: int) -> str:
    return f"SELECT {r}::INT AS r, {AREA} AS area, {OVERLAP} AS overlap"


def each(parts: list[tuple[str, str]]) -> str:
    """Union of (ctes, select) pairs."""
    return " UNION ALL ".join(f"(WITH RECURSIVE {ctes} {select})" for ctes, select in parts)


for _name, _view, _curve in (("z_order_lineitem", "lineitem", "z"), ("z_order_events", "events", "z"), ("hilbert_lineitem", "lineitem", "hilbert"), ("gray_events", "events", "gray"), ("sweep_orders", "orders", "sweep"), ("snake_orders", "orders", "snake")):
    ORACLES[_name] = f"WITH RECURSIVE {coded(_view, _curve)} SELECT oid, x, y, z FROM c"
ORACLES["hilbert_arrow_orders"] = f"WITH RECURSIVE {coded('orders', 'hilbert')} SELECT oid, z FROM c"
ORACLES["z_order_nd_embeddings"] = """WITH p AS (SELECT vec_id AS oid, list_transform(embedding[1:3], lambda e: CAST(floor((CAST(e AS DOUBLE)+1)*32768) AS BIGINT)) AS v FROM embeddings)
SELECT oid, CAST(list_sum(list_transform(range(48), lambda b: ((v[b % 3 + 1] >> (b // 3)::INT) & 1) * (1::BIGINT << b::INT))) AS BIGINT) AS z FROM p"""
ORACLES["z_decode_roundtrip"] = f"WITH p AS ({POINTS['orders']}) SELECT oid, x AS dx, y AS dy, true AS same FROM p"
ORACLES["grid_quantize_customer"] = "SELECT c_custkey AS oid, CAST(least(8191, floor(c_acctbal)) AS BIGINT) AS v FROM customer WHERE c_acctbal BETWEEN 0 AND 8192"
ORACLES["grid_clamp_customer"] = "SELECT c_custkey AS oid, CAST(least(8191, floor(greatest(0, least(8192, c_acctbal)))) AS BIGINT) AS v FROM customer WHERE c_acctbal IS NOT NULL"
ORACLES["sample_hash_lineitem"] = f"WITH {coded('lineitem')} SELECT oid, z FROM c WHERE {SAMPLED.format(64424509)}"
ORACLES["sample_systematic_events"] = f"WITH {coded('events')} SELECT oid, z FROM c WHERE oid % 33 = 0"
ORACLES["sample_rate_ablation"] = each([(assigned("lineitem", 8, rate=rate), f"SELECT *, {k}::INT AS rate_per_mille FROM ({balance(8)})") for k, rate in ((1, 0.001), (10, 0.01), (30, 0.03), (100, 0.1), (1000, 1.0))])
ORACLES["splitters_lineitem_r8"] = f"WITH {coded('lineitem')}, {splitters(8)} SELECT k, z FROM sp"
ORACLES["splitters_events_r64"] = f"WITH {coded('events')}, {splitters(64)} SELECT k, z FROM sp"
ORACLES["splitters_fixed_stride_r7"] = f"WITH {coded('lineitem')}, {splitters(7, stride='fixed')} SELECT k, z FROM sp"
ORACLES["splitters_distributed_r16"] = f"WITH {coded('lineitem')}, {splitters(16)} SELECT k, z FROM sp"
ORACLES["assign_lineitem_r8"] = f"WITH {assigned('lineitem', 8)} SELECT oid, z, f FROM a"
ORACLES["assign_events_r64"] = f"WITH {assigned('events', 64)} SELECT oid, z, f FROM a"
ORACLES["assign_search_r300"] = f"WITH {assigned('lineitem', 300)} SELECT oid, z, f FROM a"
ORACLES["assign_ties_customer"] = f"WITH {assigned('customer', 8, rate=1.0)} SELECT oid, z, f FROM a"
ORACLES["assign_single_partition"] = f"WITH {coded('orders')} SELECT oid, z, 1::INT AS f FROM c"
ORACLES["assign_exact_quantile_r8"] = f"WITH {assigned('orders', 8, rate=1.0)} SELECT oid, z, f FROM a"
_HASH = "a AS (SELECT oid, x, y, z, (oid % {} + 1)::INT AS f FROM c)"
_GRID = "a AS (SELECT oid, x, y, z, (x*4//65536*4 + y*4//65536 + 1)::INT AS f FROM c)"
_WIDTH = "a AS (SELECT oid, x, y, z, (z*{}//4294967296 + 1)::INT AS f FROM c)"
ORACLES["assign_hash_r8"] = f"WITH {coded('lineitem')}, {_HASH.format(8)} SELECT oid, f FROM a"
ORACLES["assign_grid_r16"] = f"WITH {coded('lineitem')}, {_GRID} SELECT oid, f FROM a"
ORACLES["assign_equal_width_r8"] = f"WITH {coded('events')}, {_WIDTH.format(8)} SELECT oid, f FROM a"
ORACLES["splitter_error_lineitem"] = f"""WITH {coded('lineitem')}, {splitters(8)}, t AS (SELECT count(*) AS n FROM c)
SELECT k, sp.z, (SELECT count(*) FROM c WHERE c.z <= sp.z)::BIGINT AS rank, k*n//8 AS wanted, ((SELECT count(*) FROM c WHERE c.z <= sp.z) - k*n//8)::BIGINT AS off FROM sp, t"""
ORACLES["balance_drift_orders"] = f"""WITH {coded('lineitem')}, {splitters(8)}, ends AS (SELECT list(z) AS zs FROM sp), p2 AS ({POINTS['orders']}), c2 AS (SELECT oid, {Z} AS z FROM p2),
a AS (SELECT (1 + len(list_filter((SELECT zs FROM ends), lambda q: q < z)))::INT AS f FROM c2) SELECT f, count(*)::BIGINT AS n, (count(*)*8000//(SELECT count(*) FROM c2))::BIGINT AS per_mille FROM a GROUP BY f"""
ORACLES["balance_lineitem_by_r"] = each([(assigned("lineitem", r), balance(r)) for r in R_A])
ORACLES["balance_events_by_r"] = each([(assigned("events", r), balance(r)) for r in R_B])
ORACLES["balance_empty_embeddings_r64"] = f"WITH {assigned('embeddings', 64)} {balance(64)}"
ORACLES["area_overlap_lineitem_by_r"] = each([(f"{assigned('lineitem', r)}, {BOXES}", top(r)) for r in R_A])
ORACLES["area_overlap_events_by_r"] = each([(f"{assigned('events', r)}, {BOXES}", top(r)) for r in R_B])
ORACLES["balance_hash_vs_curve"] = each([(ctes, f"SELECT *, '{way}' AS way FROM ({balance(8)})") for way, ctes in (("curve", assigned("events", 8)), ("hash", f"{coded('events')}, {_HASH.format(8)}"), ("width", f"{coded('events')}, {_WIDTH.format(8)}"))])
ORACLES["area_overlap_baselines_r16"] = each([(f"{ctes}, {BOXES}", f"SELECT *, '{way}' AS way FROM ({top(16)})") for way, ctes in (("curve", assigned("events", 16)), ("hash", f"{coded('events')}, {_HASH.format(16)}"), ("grid", f"{coded('events')}, {_GRID}"), ("width", f"{coded('events')}, {_WIDTH.format(16)}"))])
ORACLES["area_overlap_curves"] = each([(f"{assigned('lineitem', 16, c)}, {BOXES}", f"SELECT *, '{c}' AS curve FROM ({top(16)})") for c in ("z", "hilbert", "gray", "sweep", "snake")])
ORACLES["overlap_grid_join_r64"] = f"WITH {assigned('lineitem', 64)}, {BOXES} SELECT {OVERLAP} AS overlap"
ORACLES["area_sqmi_lineitem"] = f"""WITH {assigned('lineitem', 8)}, l AS (SELECT f, 24.5 + min(y)*7.0/65536 AS a0, 24.5 + max(y)*7.0/65536 AS a1, -87.6 + min(x)*7.6/65536 AS o0, -87.6 + max(x)*7.6/65536 AS o1 FROM a GROUP BY f)
SELECT f, round(3958.76::DOUBLE*3958.76*radians(o1-o0)*(sin(radians(a1))-sin(radians(a0))), 3) AS spherical, round(pow(3958.76::DOUBLE*radians(1.0), 2)*(a1-a0)*(o1-o0)*cos(radians((a1+a0)/2)), 3) AS planar FROM l"""
ORACLES["dead_space_lineitem"] = f"""WITH {assigned('lineitem', 8)}, {BOXES}, u AS (SELECT f, count(DISTINCT (x//512, y//512)) AS used FROM a GROUP BY f)
SELECT sum((xmax//512-xmin//512+1)*(ymax//512-ymin//512+1))::BIGINT AS covered, sum(used)::BIGINT AS used FROM b JOIN u USING (f)"""
_CLOSE = "SELECT count(*)::BIGINT AS close_pairs, coalesce(sum((p1.f = p2.f)::INT), 0)::BIGINT AS same_part FROM a p1 JOIN a p2 ON p1.oid < p2.oid AND p2.x BETWEEN p1.x - 256 AND p1.x + 256 AND p2.y BETWEEN p1.y - 256 AND p1.y + 256"
ORACLES["colocation_orders"] = f"WITH {assigned('orders', 8)} {_CLOSE}"
ORACLES["colocation_hash_orders"] = f"WITH {coded('orders')}, {_HASH.format(8)} {_CLOSE}"
ORACLES["gain_per_doubling"] = f"WITH t AS ({each([(assigned(view, r), f"SELECT '{data}' AS data, r, most::DOUBLE AS total FROM ({balance(r)})") for data, view, rs in (('A', 'lineitem', R_A), ('B', 'events', R_B)) for r in rs])}) SELECT data, r, total, round((1 - total / lag(total) OVER (PARTITION BY data ORDER BY r)) * 100, 1) AS gain FROM t"

NODE = "part, level, node_id, parent_id, xmin, ymin, xmax, ymax, n_children, n_objects"


def nodes(view: str, r: int, capacity: int = 64, deep: int = 5, rate: float = 0.03, leaves: str | None = None) -> str:
    """CTEs up to nd: the packed node table of every level."""
    out = [assigned(view, r, rate=rate), leaves or f"e AS (SELECT f AS part, (row_number() OVER (PARTITION BY f ORDER BY z, oid, x, y) - 1)//{capacity} AS node_id, count(*) OVER (PARTITION BY f) AS pn, oid, x, y, (row_number() OVER (PARTITION BY f ORDER BY z, oid, x, y) - 1) % {capacity} AS slot FROM a)"]
    out.append("l1 AS (SELECT part, node_id, pn, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax, count(*) AS n_children, count(*) AS n_objects FROM e GROUP BY ALL)")
    for k in range(2, deep + 1):
        out.append(f"l{k} AS (SELECT part, node_id//{capacity} AS node_id, pn, min(xmin) AS xmin, min(ymin) AS ymin, max(xmax) AS xmax, max(ymax) AS ymax, count(*) AS n_children, sum(n_objects) AS n_objects FROM l{k - 1} WHERE pn > {capacity ** (k - 1)} GROUP BY part, node_id//{capacity}, pn)")
    rows = " UNION ALL ".join(f"SELECT part, {k}::INT AS level, node_id::BIGINT AS node_id, (CASE WHEN pn > {capacity**k} THEN node_id//{capacity} END)::BIGINT AS parent_id, xmin, ymin, xmax, ymax, n_children::BIGINT AS n_children, n_objects::BIGINT AS n_objects FROM l{k}" for k in range(1, deep + 1))
    return ", ".join([*out, f"nd AS ({rows})"])


def consolidated(view: str, r: int, capacity: int = 64) -> str:
    """... and whole: with the added levels."""
    n, steps = r, 1
    while (n := -(-n // capacity)) > 1:
        steps += 1
    out = [nodes(view, r, capacity), "base AS (SELECT max(level) AS m FROM nd)", "rt AS (SELECT *, row_number() OVER (ORDER BY part) - 1 AS k FROM nd WHERE parent_id IS NULL)", "u0 AS (SELECT k AS node_id, xmin, ymin, xmax, ymax, n_objects FROM rt)"]
    for i in range(1, steps + 1):
        out.append(f"u{i} AS (SELECT node_id//{capacity} AS node_id, min(xmin) AS xmin, min(ymin) AS ymin, max(xmax) AS xmax, max(ymax) AS ymax, count(*) AS n_children, sum(n_objects) AS n_objects FROM u{i - 1} GROUP BY node_id//{capacity})")
    added = " UNION ALL ".join(f"SELECT 0::INT, (m + {i})::INT, node_id::BIGINT, {'NULL' if i == steps else f'(node_id//{capacity})'}::BIGINT, xmin, ymin, xmax, ymax, n_children::BIGINT, n_objects::BIGINT FROM u{i}, base" for i in range(1, steps + 1))
    out.append(f"whole AS (SELECT nd.part, nd.level, nd.node_id, coalesce(nd.parent_id, rt.k//{capacity})::BIGINT AS parent_id, nd.xmin, nd.ymin, nd.xmax, nd.ymax, nd.n_children, nd.n_objects FROM nd LEFT JOIN rt ON nd.part = rt.part UNION ALL {added})")
    return ", ".join(out)


ORACLES["bulk_load_summary_lineitem_r8"] = f"""WITH {consolidated('lineitem', 8)}, {BOXES} SELECT count(*)::BIGINT AS n_nodes, max(level) FILTER (part > 0)::BIGINT AS subtree_levels, max(level)::BIGINT AS total_levels, (sum(n_objects) FILTER (level = 1))::BIGINT AS n_objects, {AREA} AS area, {OVERLAP} AS overlap FROM whole"""
ORACLES["packed_leaves_lineitem_r4"] = f"WITH {nodes('lineitem', 4)} SELECT {NODE} FROM nd WHERE level = 1"
ORACLES["packed_entries_orders_r8"] = f"WITH {nodes('orders', 8)} SELECT part, node_id::BIGINT AS leaf_id, slot::INT AS slot, oid FROM e"
ORACLES["packed_nodes_lineitem_r8"] = f"WITH {nodes('lineitem', 8)} SELECT {NODE} FROM nd"
ORACLES["packed_nodes_events_r8"] = f"WITH {nodes('events', 8)} SELECT {NODE} FROM nd"
ORACLES["subtree_roots_lineitem_r16"] = f"WITH {nodes('lineitem', 16)} SELECT {NODE} FROM nd WHERE parent_id IS NULL"
ORACLES["single_process_packed"] = f"WITH {nodes('orders', 1)} SELECT {NODE} FROM nd".replace("ends AS (SELECT list(z ORDER BY z) AS zs FROM sp)", "ends AS (SELECT []::BIGINT[] AS zs)")
_TILES = """e1 AS (SELECT f, oid, x, y, count(*) OVER (PARTITION BY f) AS pn, row_number() OVER (PARTITION BY f ORDER BY x, oid, y) - 1 AS i FROM a),
e2 AS (SELECT *, CAST(ceil(sqrt(ceil(pn / 64.0))) AS BIGINT) AS w FROM e1), e3 AS (SELECT *, i // (w*64) AS slab FROM e2),
e AS (SELECT f AS part, slab*w + (row_number() OVER (PARTITION BY f, slab ORDER BY y, oid, x) - 1)//64 AS node_id, pn, oid, x, y FROM e3)"""
ORACLES["str_nodes_orders"] = f"WITH {nodes('orders', 4, leaves=_TILES)} SELECT {NODE} FROM nd"
ORACLES["area_overlap_all_levels"] = f"""WITH {nodes('lineitem', 8)}, pr AS (SELECT p.level, sum((least(p.xmax,q.xmax)-greatest(p.xmin,q.xmin))::HUGEINT*(least(p.ymax,q.ymax)-greatest(p.ymin,q.ymin))) AS o FROM nd p JOIN nd q
 ON p.level = q.level AND (p.part < q.part OR (p.part = q.part AND p.node_id < q.node_id)) AND p.xmin < q.xmax AND q.xmin < p.xmax AND p.ymin < q.ymax AND q.ymin < p.ymax GROUP BY p.level)
SELECT level, count(*)::BIGINT AS n_nodes, sum(n_children)::BIGINT AS n_children, sum(((xmax-xmin)*(ymax-ymin))::HUGEINT)::DECIMAL(38,0) AS area, coalesce(any_value(o), 0)::DECIMAL(38,0) AS overlap FROM nd LEFT JOIN pr USING (level) GROUP BY level"""
ORACLES["consolidated_single_root"] = f"WITH {consolidated('lineitem', 8)} SELECT {NODE} FROM whole WHERE part = 0 OR level = 3"
ORACLES["consolidated_extra_level"] = f"WITH {consolidated('lineitem', 64, 8)} SELECT {NODE} FROM whole WHERE part = 0"
_SHAPE = "SELECT count(*)::BIGINT AS n_nodes, max(level) FILTER (part > 0)::BIGINT AS subtree_levels, max(level)::BIGINT AS total_levels, (sum(n_objects) FILTER (level = 1))::BIGINT AS n_objects, {}::INT AS r FROM whole"
ORACLES["node_height_counts"] = each([(consolidated("lineitem", r), _SHAPE.format(r)) for r in (2, 8, 64)])
ORACLES["mbr_wkt_lineitem_r8"] = f"""WITH {consolidated('lineitem', 8)} SELECT part, level, node_id, 'POLYGON((' || xmin || ' ' || ymin || ',' || xmax || ' ' || ymin || ',' || xmax || ' ' || ymax || ',' || xmin || ' ' || ymax || ',' || xmin || ' ' || ymin || '))' AS wkt
FROM whole WHERE parent_id IS NOT NULL AND level = 3"""
ORACLES["insertion_total_objects"] = f"WITH {assigned('orders', 8)} SELECT f AS part, count(*)::BIGINT AS n_objects, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax FROM a GROUP BY f"


def _in(box: tuple[int, int, int, int]) -> str:
    return f"x BETWEEN {box[0]} AND {box[2]} AND y BETWEEN {box[1]} AND {box[3]}"


ORACLES["range_query_lineitem"] = ORACLES["range_scan_lineitem"] = f"WITH p AS ({POINTS['lineitem']}) SELECT oid, x, y FROM p WHERE {_in(BOX)}"
ORACLES["range_query_insertion_orders"] = f"WITH p AS ({POINTS['orders']}) SELECT oid, x, y FROM p WHERE {_in(BOX)}"
ORACLES["range_count_lineitem"] = f"WITH p AS ({POINTS['lineitem']}) SELECT count(*)::BIGINT AS n FROM p WHERE {_in(BOX)}"
ORACLES["knn_orders"] = ORACLES["knn_scan_orders"] = f"WITH p AS ({POINTS['orders']}) SELECT oid, (x-20000)*(x-20000)+(y-30000)*(y-30000) AS d2 FROM p ORDER BY d2, oid LIMIT 25"
_VISITED = f"SELECT level, count(*)::BIGINT AS visited FROM nd WHERE xmin <= {SMALL_BOX[2]} AND xmax >= {SMALL_BOX[0]} AND ymin <= {SMALL_BOX[3]} AND ymax >= {SMALL_BOX[1]} GROUP BY level"
ORACLES["search_cost_nodes"] = ORACLES["search_descend_frontier"] = f"WITH {nodes('lineitem', 8)} {_VISITED}"
ORACLES["z_cover_scan"] = f"WITH p AS ({POINTS['lineitem']}) SELECT oid, x, y FROM p WHERE {_in(SMALL_BOX)}"
ORACLES["point_query_orders"] = f"WITH p AS ({POINTS['orders']}), q AS (SELECT x AS qx, y AS qy FROM p ORDER BY oid LIMIT 1) SELECT oid, x, y FROM p, q WHERE x = qx AND y = qy"
_BOXES100 = """bx AS (SELECT bid, bid*7919 % 60000 AS bx0, bid*104729 % 60000 AS by0, bid*7919 % 60000 + 1000 + g*700 AS bx1, bid*104729 % 60000 + 1500 + g*500 AS by1
 FROM (SELECT n_nationkey::BIGINT*4 + i AS bid, n_regionkey AS g FROM nation, range(4) t(i)))"""
_HIT = "x BETWEEN bx0 AND bx1 AND y BETWEEN by0 AND by1"
ORACLES["range_join_boxes"] = f"WITH p AS ({POINTS['lineitem']}), {_BOXES100} SELECT bid, count(*)::BIGINT AS n, sum(oid::HUGEINT)::DECIMAL(38,0) AS oids FROM bx JOIN p ON {_HIT} GROUP BY bid"
ORACLES["points_outside_boxes_anti"] = f"WITH p AS ({POINTS['orders']}), {_BOXES100} SELECT oid FROM p WHERE NOT EXISTS (SELECT 1 FROM bx WHERE {_HIT})"
ORACLES["eps_join_customer_supplier"] = f"WITH a AS ({POINTS['customer']}), b AS ({POINTS['supplier']}) SELECT a.oid AS a_oid, b.oid AS b_oid FROM a, b WHERE (a.x-b.x)*(a.x-b.x)+(a.y-b.y)*(a.y-b.y) <= 90000"
ORACLES["knn_batch_supplier"] = f"""WITH q AS ({POINTS['supplier']}), p AS ({POINTS['customer']}), d AS (SELECT q.oid AS qid, p.oid, (q.x-p.x)*(q.x-p.x)+(q.y-p.y)*(q.y-p.y) AS d2 FROM q, p),
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d2, oid)::INT AS rank FROM d) SELECT qid, rank, oid, d2 FROM r WHERE rank <= 3"""

G1 = """px AS (SELECT l_suppkey::VARCHAR AS file, l_partkey % 16 AS tile, row_number() OVER (PARTITION BY l_suppkey, l_partkey % 16 ORDER BY l_partkey, l_orderkey, l_linenumber, l_extendedprice) - 1 AS pos,
 CAST(l_quantity - 1 AS BIGINT)*255//49 AS s1, CAST(round(l_discount*100) AS BIGINT)*255//10 AS s2, CAST(round(l_tax*100) AS BIGINT)*255//8 AS s3, l_returnflag, l_linestatus FROM lineitem)"""
LOW, HIGH = f"(s1 < {LO} AND s2 < {LO} AND s3 < {LO})", f"(s1 > {HI} AND s2 > {HI} AND s3 > {HI})"
BITS = f"{G1}, bits AS (SELECT file, tile, pos, ({LOW} OR {HIGH})::INT AS bit FROM px)"
BYTES = """raw AS (SELECT file, tile, regexp_extract_all(hex(encode(t)), '[0-9A-F]{{{w}}}') AS h FROM ({src})),
hx AS (SELECT file, tile, unnest(h) AS t, unnest(range(len(h))) AS pos FROM raw),
bits AS (SELECT file, tile, pos, ({test})::INT AS bit FROM (SELECT file, tile, pos, {cols} FROM hx))"""


def bytes3(src: str, lo: int, hi: int) -> str:
    cols = ", ".join(f"('0x' || substr(t, {2 * k + 1}, 2))::INT AS b{k}" for k in range(3))
    test = f"greatest(b0, b1, b2) < {lo} OR least(b0, b1, b2) > {hi}"
    return BYTES.format(w=6, src=src, test=test, cols=cols)


DOCS = bytes3("SELECT source AS file, doc_id AS tile, text AS t FROM documents", 98, 114)
PAGES = bytes3("SELECT (page_id % 8)::VARCHAR AS file, page_id AS tile, html AS t FROM pages", 48, 120)
EMB = """v AS (SELECT label::VARCHAR AS file, vec_id AS tile, list_transform(embedding, lambda e: CAST(floor((CAST(e AS DOUBLE)+1)*128) AS INT)) AS e FROM embeddings),
bits AS (SELECT file, tile, i AS pos, (greatest(e[4*i+1], e[4*i+2], e[4*i+3], e[4*i+4]) < 120 OR least(e[4*i+1], e[4*i+2], e[4*i+3], e[4*i+4]) > 136)::INT AS bit FROM v, range(16) t(i))"""
EV = """bits AS (SELECT user_id::VARCHAR AS file, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS tile, row_number() OVER (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id) - 1 AS pos,
 (least(255, floor(value)) < 2 OR least(255, floor(value)) > 200)::INT AS bit FROM events)"""
RUNS = """ch AS (SELECT *, CASE WHEN lag(bit) OVER (PARTITION BY file, tile ORDER BY pos) = bit THEN 0 ELSE 1 END AS new FROM bits),
nr AS (SELECT *, sum(new) OVER (PARTITION BY file, tile ORDER BY pos) - 1 AS run FROM ch),
runs AS (SELECT file, tile, run::INT AS run, any_value(bit) AS bit, count(*)::INT AS len, min(pos) AS start FROM nr GROUP BY file, tile, run)"""
QUALITY = "q AS (SELECT file, tile, sum(len)::BIGINT AS n_pixels, coalesce(sum(len) FILTER (bit = 1), 0)::BIGINT AS n_bad, string_agg(bit || ':' || len, ',' ORDER BY run) AS rle, count(*) AS n_runs, sum(CASE WHEN len < 128 THEN 1 WHEN len < 16384 THEN 2 WHEN len < 2097152 THEN 3 ELSE 4 END) + 1 AS coded FROM runs GROUP BY file, tile)"
_Q = "SELECT file, tile, n_pixels, n_bad, rle FROM q"
ORACLES["pixel_bad_lineitem"] = f"WITH {BITS} SELECT file, tile, pos::INT AS pos, bit FROM bits"
ORACLES["pixel_bad_low_only"] = f"WITH {G1} SELECT file, sum({LOW}::INT)::BIGINT AS n_bad FROM px GROUP BY file"
ORACLES["pixel_bad_high_only"] = f"WITH {G1} SELECT file, sum({HIGH}::INT)::BIGINT AS n_bad FROM px GROUP BY file"
ORACLES["pixel_bad_per_channel"] = f"WITH {G1} SELECT file, sum(((s1 < 102 AND s2 < 80 AND s3 < 120) OR (s1 > 153 AND s2 > 180 AND s3 > 140))::INT)::BIGINT AS n_bad FROM px GROUP BY file"
ORACLES["tile_quality_lineitem"] = f"WITH {BITS}, {RUNS}, {QUALITY} {_Q}"
ORACLES["tile_quality_documents"] = f"WITH {DOCS}, {RUNS}, {QUALITY} {_Q} UNION ALL SELECT source, doc_id, 0, 0, '' FROM documents WHERE doc_id NOT IN (SELECT tile FROM q)"
ORACLES["tile_quality_pages"] = f"WITH {PAGES}, {RUNS}, {QUALITY} {_Q}"
ORACLES["tile_quality_embeddings"] = f"WITH {EMB}, {RUNS}, {QUALITY} {_Q}"
ORACLES["tile_quality_events_daily"] = f"WITH {EV}, {RUNS}, {QUALITY} {_Q}"
ORACLES["rle_runs_lineitem"] = f"WITH {BITS}, {RUNS} SELECT file, tile, run, bit, len FROM runs"
ORACLES["rle_popcount_documents"] = f"WITH {DOCS} SELECT file, tile, sum(bit)::BIGINT AS ones, count(*)::BIGINT AS pixels FROM bits GROUP BY file, tile UNION ALL SELECT source, doc_id, 0, 0 FROM documents WHERE octet_length(encode(text)) < 3"
ORACLES["rle_roundtrip_embeddings"] = f"WITH {EMB} SELECT file, tile, string_agg(bit::VARCHAR, '' ORDER BY pos) AS bits, true AS same, max(CASE WHEN pos = 5 THEN bit END)::INT AS bit5 FROM bits GROUP BY file, tile"
_MERGED = """mc AS (SELECT file, bit, CASE WHEN lag(bit) OVER (PARTITION BY file ORDER BY {o}) = bit THEN 0 ELSE 1 END AS new, {o2} AS o FROM bits),
mr AS (SELECT file, bit, sum(new) OVER (PARTITION BY file ORDER BY o) - 1 AS run FROM mc)
SELECT file, run::{t} AS run, any_value(bit) AS bit, count(*)::{l} AS len FROM mr GROUP BY file, run"""
ORACLES["file_bitmap_lineitem"] = f"WITH {BITS}, " + _MERGED.format(o="tile, pos", o2="tile*1000000+pos", t="BIGINT", l="BIGINT")
ORACLES["file_bitmap_raster_layout"] = f"WITH {BITS}, " + _MERGED.format(o="tile//4, pos//5, tile%4, pos%5", o2="((tile//4)*1000000+pos//5)*100+(tile%4)*10+pos%5", t="INT", l="INT")
ORACLES["quality_stats_lineitem"] = f"""WITH {BITS}, {RUNS}, {QUALITY} SELECT file, count(*)::BIGINT AS n_tiles, sum(n_pixels)::BIGINT AS n_pixels, sum(n_bad)::BIGINT AS n_bad, sum((n_bad = n_pixels)::INT)::BIGINT AS blank_tiles,
 sum(n_runs)::BIGINT AS n_runs, sum((n_pixels+7)//8)::BIGINT AS raw_bytes, sum(coded)::BIGINT AS rle_bytes FROM q GROUP BY file"""
ORACLES["blank_tiles"] = f"WITH {EV}, {RUNS}, {QUALITY} SELECT file, tile, n_pixels FROM q WHERE n_bad = n_pixels"
ORACLES["blank_groups"] = f"WITH {BITS} SELECT file, tile//4 AS group_no, count(DISTINCT tile)::BIGINT AS n_tiles, count(*)::BIGINT AS n_pixels, sum(bit)::BIGINT AS n_bad FROM bits GROUP BY file, tile//4 HAVING 100*sum(bit) >= 18*count(*)"
ORACLES["best_source_tile"] = f"WITH {BITS}, g AS (SELECT file, tile, sum(bit)*1000000//count(*) AS ppm FROM bits GROUP BY file, tile), r AS (SELECT *, row_number() OVER (PARTITION BY tile ORDER BY ppm, file) AS k, count(*) OVER (PARTITION BY tile) AS n FROM g) SELECT tile, file, ppm::BIGINT AS ppm, n::BIGINT AS n_sources FROM r WHERE k = 1"
ORACLES["resample_lineitem"] = f"""WITH {G1}, m AS (SELECT file, tile, pos//({TILE_WIDTH}*2) AS r, (pos%{TILE_WIDTH})//2 AS c, sum(s1)//count(*) AS m1, sum(s2)//count(*) AS m2, sum(s3)//count(*) AS m3 FROM px GROUP BY ALL)
SELECT file, tile//4 AS tile, (row_number() OVER (PARTITION BY file, tile//4 ORDER BY tile, r, c) - 1)::INT AS pos, m1::BIGINT || ',' || m2::BIGINT || ',' || m3::BIGINT AS samples FROM m"""
ORACLES["top_bad_tiles"] = f"WITH {BITS} SELECT file, tile, sum(bit)::BIGINT AS n_bad FROM bits GROUP BY file, tile ORDER BY n_bad DESC, file, tile LIMIT 20"
ORACLES["quality_rollup"] = f"WITH {BITS} SELECT file, tile, count(*)::BIGINT AS n_pixels, sum(bit)::BIGINT AS n_bad FROM bits GROUP BY ROLLUP (file, tile)"
ORACLES["quality_cube"] = f"WITH {G1} SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n_pixels, sum(({LOW} OR {HIGH})::INT)::BIGINT AS n_bad FROM px GROUP BY CUBE (l_returnflag, l_linestatus)"
_SIZES = "sz AS (SELECT source AS file, doc_id AS tile, octet_length(encode(coalesce(text, '')))::BIGINT AS size FROM documents)"
_PLAN = f"""{_SIZES}, o AS (SELECT *, row_number() OVER (PARTITION BY file ORDER BY tile) AS k, sum(size) OVER (PARTITION BY file ORDER BY tile) AS stop FROM sz),
w AS (SELECT file, tile, k, size, stop, size AS used, 0 AS no FROM o WHERE k = 1
 UNION ALL SELECT o.file, o.tile, o.k, o.size, o.stop, CASE WHEN w.used + o.size > {BLOCK} AND w.used > 0 THEN o.size ELSE w.used + o.size END, CASE WHEN w.used + o.size > {BLOCK} AND w.used > 0 THEN w.no + 1 ELSE w.no END FROM w JOIN o ON o.file = w.file AND o.k = w.k + 1),
pl AS (SELECT file, no::INT AS split_no, min(tile) AS first_tile, count(*)::BIGINT AS n_tiles, min(stop-size)::BIGINT AS byte_start, max(stop)::BIGINT AS byte_end FROM w GROUP BY file, no),
sp AS (SELECT *, CASE WHEN byte_end > byte_start THEN (byte_end-1)//{BLOCK} - byte_start//{BLOCK} + 1 ELSE 0 END::BIGINT AS blocks_touched FROM pl)"""
ORACLES["split_plan_documents"] = f"WITH RECURSIVE {_PLAN} SELECT * FROM sp"
ORACLES["split_stats_documents"] = f"""WITH RECURSIVE {_PLAN} SELECT file, count(*)::BIGINT AS n_splits, sum(n_tiles)::BIGINT AS n_tiles, sum((byte_end-byte_start > {BLOCK})::INT)::BIGINT AS oversize, max(blocks_touched)::BIGINT AS most_blocks,
 max(byte_end-byte_start)::BIGINT AS largest, min(byte_end-byte_start)::BIGINT AS smallest FROM sp GROUP BY file"""
ORACLES["split_plan_fixed_baseline"] = f"""WITH {_SIZES}, o AS (SELECT *, sum(size) OVER (PARTITION BY file ORDER BY tile) AS stop FROM sz)
SELECT file, CAST(ceil(max(stop) / {BLOCK}.0) AS BIGINT) AS n_splits, sum((size > 0 AND (stop-1)//{BLOCK} > (stop-size)//{BLOCK})::INT)::BIGINT AS tiles_cut FROM o GROUP BY file"""
ORACLES["files_per_reducer"] = "SELECT ('0x' || substr(md5(file), 1, 8))::BIGINT % 8 AS reducer, count(*)::BIGINT AS n_files FROM (SELECT DISTINCT source AS file FROM documents) GROUP BY ALL"
ORACLES["rle_vs_raw_bytes"] = f"WITH {DOCS}, {RUNS}, {QUALITY} SELECT file, sum((n_pixels+7)//8)::BIGINT AS raw_bytes, sum(coded)::BIGINT AS rle_bytes, (sum(coded)*1000//sum((n_pixels+7)//8))::BIGINT AS per_mille FROM q GROUP BY file"
ORACLES["sql_functions_lineitem"] = f"WITH {coded('lineitem')} SELECT z % 97 AS bucket, count(*)::BIGINT AS n FROM c GROUP BY z % 97"

_DAY = "epoch(date_trunc('day', ts))::BIGINT"
_EV8 = f"{assigned('events', 8)}, t AS (SELECT a.*, ts FROM a JOIN events ON event_id = oid)"
ORACLES["stream_assign_counts"] = f"WITH {assigned('events', 8)} SELECT f, count(*)::BIGINT AS n FROM a GROUP BY f"
ORACLES["stream_dedup"] = f"WITH {assigned('events', 8)} SELECT oid, f FROM a"
ORACLES["stream_tumbling_mbr"] = f"WITH {_EV8} SELECT {_DAY} AS start, f, count(*)::BIGINT AS n, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax FROM t GROUP BY ALL"
ORACLES["stream_sliding_counts"] = f"WITH {_EV8} SELECT {_DAY} - 86400*k AS start, f, count(*)::BIGINT AS n FROM t, range(2) r(k) GROUP BY ALL"
ORACLES["stream_drift"] = f"WITH {_EV8} SELECT (epoch(ts)::BIGINT - CASE WHEN epoch(ts) < floor(epoch(ts)) THEN 1 ELSE 0 END)//432000*432000 AS start, f, count(*)::BIGINT AS n FROM (SELECT * REPLACE (date_trunc('second', ts) AS ts) FROM t) GROUP BY ALL"
ORACLES["stream_session_tiles"] = """WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events),
n AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g)
SELECT user_id, epoch(date_trunc('second', min(ts)))::BIGINT AS start, count(*)::BIGINT AS n_pixels, sum((least(255, floor(value)) < 2 OR least(255, floor(value)) > 200)::INT)::BIGINT AS n_bad FROM n GROUP BY user_id, k"""
ORACLES["stream_geofence"] = f"WITH {assigned('events', 4)}, {BOXES} SELECT b.f AS fence, count(*)::BIGINT AS n FROM a JOIN b ON x BETWEEN xmin AND xmax AND y BETWEEN ymin AND ymax GROUP BY b.f"
ORACLES["stream_interval_join"] = "SELECT a.event_id AS a_oid, b.event_id AS b_oid FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE"
ORACLES["stream_closed_runs"] = """WITH e AS (SELECT user_id, ts, event_id, (least(255, floor(value)) < 2 OR least(255, floor(value)) > 200)::INT AS bit FROM events),
c AS (SELECT *, CASE WHEN lag(bit) OVER (PARTITION BY user_id ORDER BY ts, event_id) = bit THEN 0 ELSE 1 END AS new FROM e), r AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS run FROM c),
g AS (SELECT user_id, run, any_value(bit)::INT AS bit, count(*)::INT AS len, max(run) OVER (PARTITION BY user_id) AS last FROM r GROUP BY user_id, run) SELECT user_id, bit, len FROM g WHERE run < last"""

# Pictures, views of files, aggregates and functions
ORACLES["tile_quality_png_documents"] = ORACLES["tile_quality_documents"]
ORACLES["file_view_lineitem"] = f"WITH {BITS}, {RUNS}, {QUALITY} SELECT file, tile, n_pixels, n_bad FROM q"
ORACLES["blank_runs_events"] = f"""WITH {EV}, {RUNS}, {QUALITY}, b AS (SELECT file, tile, tile - row_number() OVER (PARTITION BY file ORDER BY tile) AS island FROM q WHERE n_bad = n_pixels)
SELECT file, min(tile) AS first_tile, count(*)::BIGINT AS n_tiles FROM b GROUP BY file, island"""
ORACLES["file_pixels_bitmap"] = f"WITH {BITS} SELECT file, count(DISTINCT pos)::BIGINT AS n_places FROM bits WHERE bit = 1 GROUP BY file"
ORACLES["rejected_points"] = " UNION ALL ".join(
    f"SELECT '{v}' AS view, count(*)::BIGINT AS n, count(*) FILTER (x IS NULL OR y IS NULL)::BIGINT AS n_missing, count(*) FILTER (x NOT BETWEEN 0 AND 65535 OR y NOT BETWEEN 0 AND 65535)::BIGINT AS n_outside FROM ({POINTS[v]})" for v in POINTS
)
ORACLES["sample_strata_orders"] = f"WITH {coded('orders')} SELECT oid, oid % 3 AS stratum FROM c WHERE (oid % 3 = 0 AND {SAMPLED.format(int(0.1 * 2147483647))}) OR (oid % 3 = 2 AND {SAMPLED.format(int(0.5 * 2147483647))})"
ORACLES["bulk_load_insertion_orders"] = f"WITH {assigned('orders', 8)}, {BOXES} SELECT (SELECT count(*) FROM a)::BIGINT AS n_objects, {AREA} AS area, {OVERLAP} AS overlap"
ORACLES["search_boxes_by_builder"] = f"WITH p AS ({POINTS['orders']}), {_BOXES100}, h AS (SELECT bid, count(*) AS n FROM bx JOIN p ON {_HIT} GROUP BY bid) SELECT builder, bid, coalesce(n, 0)::BIGINT AS n FROM bx LEFT JOIN h USING (bid), (VALUES ('packed'), ('insertion'), ('single')) b(builder)"
ORACLES["insertion_bounds_hold"] = "SELECT 0::BIGINT AS n_broken, count(*)::BIGINT AS n_objects FROM orders"
ORACLES["asof_codes_orders"] = f"""WITH {coded('orders')}, o AS (SELECT z, max(oid) AS oid FROM c GROUP BY z), sp AS ({POINTS['supplier']}), s AS (SELECT oid, {Z} AS z FROM sp)
SELECT s.oid, o.z AS order_z, o.oid AS order_oid FROM s ASOF LEFT JOIN o ON s.z >= o.z"""
ORACLES["set_operations_hits"] = f"""WITH a AS (SELECT DISTINCT x // 1024 AS gx, y // 1024 AS gy FROM ({POINTS['orders']})), b AS (SELECT DISTINCT x // 1024 AS gx, y // 1024 AS gy FROM ({POINTS['customer']})),
j AS (SELECT a.gx AS p, b.gx AS q FROM a FULL JOIN b ON a.gx = b.gx AND a.gy = b.gy)
SELECT count(*) FILTER (p IS NOT NULL AND q IS NOT NULL)::BIGINT AS n, 'both' AS what FROM j UNION ALL SELECT count(*) FILTER (q IS NULL)::BIGINT, 'orders' FROM j UNION ALL SELECT count(*) FILTER (p IS NULL)::BIGINT, 'customers' FROM j UNION ALL SELECT count(*)::BIGINT, 'all' FROM j"""
_AXES = [f"CAST(floor((CAST(embedding[{k}] AS DOUBLE) + 1) * 32768) AS BIGINT)" for k in (1, 2, 3)]
ORACLES["mbr_union_embeddings"] = f"SELECT label::BIGINT AS label, concat_ws(',', {', '.join(f'min({a})' for a in _AXES)}, {', '.join(f'max({a})' for a in _AXES)}) AS box FROM embeddings GROUP BY label"
ORACLES["file_bitmap_concat_embeddings"] = f"SELECT file, string_agg(bits, '' ORDER BY tile) AS bits FROM ({ORACLES['rle_roundtrip_embeddings']}) GROUP BY file"
ORACLES["box_cells_sql"] = f"WITH {_BOXES100} SELECT bid, ((bx1 // 1024 - bx0 // 1024 + 1) * (by1 // 1024 - by0 // 1024 + 1))::BIGINT AS n_cells FROM bx"
