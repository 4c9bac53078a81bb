"""Every method as a query over the given tables, with SQL beside it where SQL can say it."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as o
from .functions import alias
from .functions.geometry import Ball, Box
from .operators import apps, baselines, blocks, draw, hybrid, line, online, shards, stats
from .operators.cover import cost_model, cover, in_box, lca, merge_adjacent, tightness
from .operators.levels import LevelStore
from .plans import layouts, planner, surface
from .plans.storage import kept, stored_bytes, written
from .sources import boxes as bx
from .sources import points as pts
from .streaming import inserts

LEAF = 32
K = 20
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def index(spark: SparkSession, sf: str, kind: str = "median", name: str = "lineitem_plane", leaf: int = LEAF, d: int = 2) -> layouts.Index:
    """An index of a point set, built once for a session."""
    source = {"lineitem_plane": pts.lineitem_plane, "orders_plane": pts.orders_plane, "events_plane": pts.events_plane}
    load = (lambda: source[name](spark, sf)) if name in source else (lambda: (pts.lineitem_space if name == "lineitem_space" else pts.embedding_space)(spark, sf, d))
    return kept(spark, ("index", sf, kind, name, leaf, d), lambda: getattr(layouts, kind)(load(), d, leaf))


def line_boxes(spark: SparkSession, k: int = K) -> DataFrame:
    return bx.boxes(spark, bx.LINE_BOXES, k)


# ---- point sets

POINTS = "SELECT * FROM p"
query("pt_lineitem_plane", o.q(o.P2, tail=POINTS))(pts.lineitem_plane)
query("pt_orders_plane", o.q(o.ORDERS, tail=POINTS))(pts.orders_plane)
query("pt_events_plane", o.q(o.EVENTS, tail=POINTS))(pts.events_plane)
query("pt_events_user", o.q(o.EVENTS, tail="SELECT p.pid, c0, c1, n AS w FROM p JOIN events ON event_id = pid JOIN (SELECT user_id, count(*) AS n FROM events GROUP BY 1) USING (user_id)"))(lambda s, d: pts.events_plane(s, d, "user"))
query("pt_lineitem_space7", o.q(o.space(7), tail=POINTS))(lambda s, d: pts.lineitem_space(s, d, 7))
query("pt_embedding_space7", "SELECT vec_id AS pid, " + ", ".join(f"CAST(floor((CAST(embedding[{i + 1}] AS DOUBLE) + 1) * 32768) AS BIGINT) AS c{i}" for i in range(7)) + ", CAST(label + 1 AS BIGINT) AS w FROM embeddings")(lambda s, d: pts.embedding_space(s, d, 7))
query("pt_docs_line", "SELECT doc_id AS pid, n_chars AS c0, CAST(1 AS BIGINT) AS w FROM documents")(pts.docs_line)


@query("range_count_grid", o.q(o.P2, o.GRID, tail="SELECT qid, count(pid) AS n, CAST(coalesce(sum(w), 0) AS BIGINT) AS w FROM boxes LEFT JOIN p ON " + o.holds() + " GROUP BY qid"))
def range_count_grid(spark, sf):
    b = bx.boxes(spark, bx.grid_bounds())
    got = in_box(pts.lineitem_plane(spark, sf), b, 2).groupBy("qid").agg(F.count("*").alias("n"), F.sum("w").alias("w"))
    return b.select("qid").join(got, "qid", "left").na.fill(0)


# ---- layouts and trees

NODE = "SELECT node, parent, CAST(level AS INTEGER) AS level, lo, hi, wsum, is_leaf, b_lo0, b_hi0, b_lo1, b_hi1 FROM nodes"
NODE_COLUMNS = ["node", "parent", "level", "lo", "hi", "wsum", "is_leaf", "b_lo0", "b_hi0", "b_lo1", "b_hi1"]
TREES = {"median": o.median(LEAF), "morton": o.morton(LEAF), "packed": o.packed(LEAF)}
for _kind, _sql in TREES.items():
    query(f"{_kind}_layout", o.q(o.P2, _sql, tail="SELECT pos, leaf, pid FROM layout"))(lambda s, d, k=_kind: index(s, d, k).layout.select("pos", "leaf", "pid"))
    query(f"{_kind}_nodes", o.q(o.P2, _sql, tail=NODE))(lambda s, d, k=_kind: index(s, d, k).nodes.select(*NODE_COLUMNS))
    query(f"{_kind}_cover", o.q(o.P2, o.LINE, _sql, o.cover(), tail="SELECT qid, node, lo, hi, wsum, interior FROM cover"))(lambda s, d, k=_kind: cover(index(s, d, k), line_boxes(s)))
    query(f"{_kind}_tightness", o.q(o.P2, o.LINE, _sql, o.cover(), tail="SELECT b.qid, count(*) FILTER (c.interior) AS m_interior, count(*) FILTER (NOT c.interior) AS m_boundary, CAST(coalesce(sum(c.hi - c.lo), 0) AS BIGINT) AS cover_points, CAST(coalesce(sum(c.wsum), 0) AS BIGINT) AS cover_weight, any_value(r.n) AS box_points, any_value(r.w) AS box_weight FROM boxes b LEFT JOIN cover c USING (qid) JOIN (SELECT qid, count(pid) AS n, CAST(coalesce(sum(w), 0) AS BIGINT) AS w FROM boxes LEFT JOIN p ON " + o.holds() + " GROUP BY qid) r USING (qid) GROUP BY b.qid"))(lambda s, d, k=_kind: tightness(index(s, d, k), line_boxes(s)))
    query(f"{_kind}_levels", o.q(o.P2, _sql, tail="SELECT CAST(level AS INTEGER) AS level, count(*) AS nodes, count(*) FILTER (is_leaf) AS leaves, CAST(sum(hi - lo) AS BIGINT) AS points FROM nodes GROUP BY 1"))(lambda s, d, k=_kind: stats.level_counts(index(s, d, k)))
    query(f"uniform_draws_{_kind}", o.q(o.P2, o.LINE, _sql, o.uniform(), tail=o.DRAWS))(lambda s, d, k=_kind: draw.uniform(index(s, d, k), line_boxes(s)))
    query(f"uniform_scan_{_kind}", o.q(o.P2, o.LINE, _sql, o.scan(), tail=o.DRAWS))(lambda s, d, k=_kind: draw.uniform(index(s, d, k), line_boxes(s), boundary_scan=True))
    query(f"weighted_combined_{_kind}", o.q(o.P2, o.LINE, _sql, o.combined({"median": 11, "morton": 16, "packed": 4}[_kind]), tail=o.DRAWS))(lambda s, d, k=_kind: draw.weighted(index(s, d, k), line_boxes(s)))
    query(f"weighted_dual_scan_{_kind}", o.q(o.P2, o.LINE, _sql, o.dual_scan(), tail=o.DRAWS))(lambda s, d, k=_kind: draw.weighted(index(s, d, k), line_boxes(s), inner="dual", boundary_scan=True))
    query(f"weighted_dual_{_kind}", o.q(o.P2, o.LINE, _sql, o.dual(), tail=o.DRAWS))(lambda s, d, k=_kind: draw.weighted(index(s, d, k), line_boxes(s), inner="dual"))
    query(f"weighted_scan_{_kind}", o.q(o.P2, o.LINE, _sql, o.weighted_scan({"median": 11, "morton": 16, "packed": 4}[_kind]), tail=o.DRAWS))(lambda s, d, k=_kind: draw.weighted(index(s, d, k), line_boxes(s), boundary_scan=True))
    query(f"expected_refusal_{_kind}", o.q(o.P2, o.LINE, _sql, o.cover(), tail="SELECT qid, cover_mass, coalesce(n, 0) AS box_mass FROM (SELECT qid, CAST(sum(wsum) AS BIGINT) AS cover_mass FROM cover GROUP BY qid) LEFT JOIN (SELECT qid, CAST(sum(w) AS BIGINT) AS n FROM boxes JOIN p ON " + o.holds() + " GROUP BY qid) USING (qid)"))(lambda s, d, k=_kind: draw.expected_refusal(index(s, d, k), line_boxes(s), "w"))

MEDIAN, MORTON = TREES["median"], TREES["morton"]
query("morton_keys", o.q(o.P2, MORTON, tail="SELECT pid, z, pos FROM placed"))(lambda s, d: _morton_keys(s, d))


def _morton_keys(spark, sf):
    p = pts.lineitem_plane(spark, sf)
    edge = p.agg(F.min("c0"), F.max("c0"), F.min("c1"), F.max("c1")).first()
    from .functions.geometry import cell, interleaved

    z = interleaved([cell(F.col("c0"), edge[0], edge[1], 16), cell(F.col("c1"), edge[2], edge[3], 16)], 16)
    return p.select("pid", z.alias("z")).join(index(spark, sf, "morton").layout.select("pid", "pos"), "pid")


query("morton_cover_merged", o.q(o.P2, o.LINE, MORTON, o.cover(), "b AS (SELECT *, CASE WHEN lag(hi) OVER w = lo AND lag(interior) OVER w = interior THEN 0 ELSE 1 END AS new FROM cover WINDOW w AS (PARTITION BY qid ORDER BY lo))", "r AS (SELECT *, sum(new) OVER (PARTITION BY qid ORDER BY lo) AS run FROM b)", tail="SELECT qid, CAST(run AS BIGINT) AS run, min(lo) AS lo, max(hi) AS hi, bool_and(interior) AS interior, count(*) AS pieces FROM r GROUP BY qid, run"))(lambda s, d: merge_adjacent(cover(index(s, d, "morton"), line_boxes(s))))
query("hilbert_cover")(lambda s, d: cover(kept(s, ("hilbert", d), lambda: layouts.morton(pts.lineitem_plane(s, d), 2, LEAF, curve="hilbert")), line_boxes(s)))
query("sharded_median_tightness")(lambda s, d: tightness(kept(s, ("sharded", d), lambda: layouts.median_sharded(pts.lineitem_plane(s, d), 2, LEAF, 8)), line_boxes(s)))
_BALL = "boxes AS (SELECT * FROM (VALUES (1, 3000000, 1000, 200000), (2, 5000000, 1200, 900000)) t(qid, m0, m1, r))"
_NEAR = " + ".join(f"pow(CAST(greatest(n.b_lo{i} - m{i}, 0, m{i} - n.b_hi{i}) AS DOUBLE), 2)" for i in (0, 1))
_FAR = " + ".join(f"pow(CAST(greatest(abs(n.b_lo{i} - m{i}), abs(n.b_hi{i} - m{i})) AS DOUBLE), 2)" for i in (0, 1))
_BALL_COVER = f"rel AS (SELECT CAST(qid AS BIGINT) AS qid, n.*, {_NEAR} <= pow(CAST(r AS DOUBLE), 2) AS met, {_FAR} <= pow(CAST(r AS DOUBLE), 2) AS inner_one FROM boxes, nodes n)"
query("ball_cover", o.q(o.P2, _BALL, MEDIAN, _BALL_COVER, tail="SELECT a.qid, a.node, a.lo, a.hi, a.wsum, a.inner_one AS interior FROM rel a LEFT JOIN rel b ON b.qid = a.qid AND b.node = a.parent WHERE a.met AND NOT coalesce(b.inner_one, false) AND (a.inner_one OR a.is_leaf)"))(lambda s, d: cover(index(s, d), s.createDataFrame([(1, 3000000, 1000, 200000, 10), (2, 5000000, 1200, 900000, 10)], "qid bigint, m0 bigint, m1 bigint, r bigint, k bigint"), Ball(2)))
_HIERARCHY = """leafed AS (SELECT *, c1 // 100 + 1 AS leaf FROM p), layout AS (SELECT *, row_number() OVER (ORDER BY leaf, pid) - 1 AS pos FROM leafed),
nodes AS (SELECT leaf AS node, CAST(0 AS BIGINT) AS parent, 1 AS level, min(pos) AS lo, max(pos) + 1 AS hi, CAST(sum(w) AS BIGINT) AS wsum, true AS is_leaf, min(c0) AS b_lo0, max(c0) AS b_hi0, min(c1) AS b_lo1, max(c1) AS b_hi1 FROM layout GROUP BY leaf
  UNION ALL SELECT 0, -1, 0, 0, count(*), CAST(sum(w) AS BIGINT), false, min(c0), max(c0), min(c1), max(c1) FROM layout)"""


def hierarchy(spark, sf) -> layouts.Index:
    """Orders under a given tree: a root, and a leaf for each hundred days."""

    def make():
        p = pts.orders_plane(spark, sf)
        leaf_of = p.select("pid", (F.call_function("div", F.col("c1"), F.lit(100).cast("bigint")) + 1).alias("leaf"))
        edges = leaf_of.select(F.col("leaf").alias("child"), F.lit(0).cast("bigint").alias("parent"), F.col("leaf").alias("ord")).distinct()
        return layouts.from_hierarchy(p, edges, leaf_of, 2, 1)

    return kept(spark, ("hierarchy", sf), make)


_ORDER_BOXES = {1: bx.ORDER_BOX, 2: ((0, 60000000), (0, 2600))}
query("hierarchy_cover", o.q(o.ORDERS, o.boxes(_ORDER_BOXES, K), _HIERARCHY, o.cover(), tail="SELECT qid, node, lo, hi, wsum, interior FROM cover"))(lambda s, d: cover(hierarchy(s, d), bx.boxes(s, _ORDER_BOXES, K)))
query("hierarchy_draws", o.q(o.ORDERS, o.boxes(_ORDER_BOXES, K), _HIERARCHY, o.uniform(), tail=o.DRAWS))(lambda s, d: draw.uniform(hierarchy(s, d), bx.boxes(s, _ORDER_BOXES, K)))
query("lca_node", o.q(o.P2, o.LINE, MEDIAN, "met AS (SELECT qid, n.node, n.level FROM boxes JOIN nodes n ON " + o._rel(2, "n")[0] + ")", "alone AS (SELECT qid, level, min(node) AS node, count(*) AS c FROM met GROUP BY 1, 2)", tail="SELECT qid, node, CAST(level AS INTEGER) AS level FROM (SELECT *, bool_and(c = 1) OVER (PARTITION BY qid ORDER BY level) AS ok FROM alone) WHERE ok QUALIFY row_number() OVER (PARTITION BY qid ORDER BY level DESC) = 1"))(lambda s, d: lca(index(s, d), line_boxes(s)))
query("cost_model", o.q(o.P2, o.LINE, MEDIAN, o.cover(), "met AS (SELECT qid, count(*) AS visited FROM boxes JOIN nodes n ON " + o._rel(2, "n")[0] + " LEFT JOIN nodes q ON q.node = n.parent WHERE NOT coalesce(" + o._rel(2, "q")[1] + ", false) GROUP BY qid)", tail="SELECT b.qid, k, coalesce(visited, 0) AS visited, coalesce(m, 0) AS m, coalesce(visited, 0) + coalesce(m, 0) + k AS cost FROM boxes b LEFT JOIN met USING (qid) LEFT JOIN (SELECT qid, count(*) AS m FROM cover GROUP BY qid) USING (qid)"))(lambda s, d: cost_model(index(s, d), line_boxes(s)))
query("alias_cost", o.q(o.P2, o.LINE, MEDIAN, o.cover(), tail="SELECT qid, count(*) AS m, count(*) FILTER (interior) AS interior, count(*) FILTER (NOT interior) AS boundary, CAST(coalesce(sum(hi - lo) FILTER (NOT interior), 0) AS BIGINT) AS scanned FROM cover GROUP BY qid"))(lambda s, d: stats.alias_cost(index(s, d), line_boxes(s)))
_SIDES = "c AS (SELECT qid, CAST(coalesce(sum(hi - lo) FILTER (interior), 0) AS BIGINT) AS i, CAST(coalesce(sum(hi - lo) FILTER (NOT interior), 0) AS BIGINT) AS e FROM cover GROUP BY qid), r AS (SELECT qid, CAST(1000 AS BIGINT) AS k, coalesce(i, 0) AS i, coalesce(e, 0) AS e, coalesce(i, 0) + coalesce(e, 0) // 2 AS x FROM boxes LEFT JOIN c USING (qid))"
query("planner_choice", o.q(o.P2, o.LINE, MEDIAN, o.cover(), _SIDES, tail="SELECT qid, k, x AS expected, e AS boundary, CASE WHEN i + e = 0 THEN 'empty' WHEN k <= 4 AND x >= 0.3 * (SELECT count(*) FROM p) THEN 'random_descent' WHEN k >= 0.5 * x THEN 'range_then_draw' WHEN k * (i + e) / CAST(greatest(x, 1) AS DOUBLE) - k > e THEN 'boundary_scan' ELSE 'cover' END AS method FROM r"))(lambda s, d: planner.choose(index(s, d), line_boxes(s, 1000)))

# ---- alias tables

_ITEMS = "it AS (SELECT c1 // 100 AS g, pid, w FROM p)"


def _items(spark, sf):
    return pts.orders_plane(spark, sf).select(F.call_function("div", F.col("c1"), F.lit(100).cast("bigint")).alias("grp"), "pid", "w")


query("alias_table", o.q(o.ORDERS, _ITEMS, o.alias("t", "it", "g", "pid", "w"), tail="SELECT grp, slot, slots, total, own, item, alias FROM t"))(lambda s, d: alias.build_sql(_items(s, d), "grp", "pid", "w"))
query("alias_mass", o.q(o.ORDERS, _ITEMS, tail="SELECT g AS grp, pid AS item, CAST(w * count(*) OVER (PARTITION BY g) AS BIGINT) AS mass FROM it"))(lambda s, d: alias.masses(alias.build_sql(_items(s, d), "grp", "pid", "w"), "grp").select("grp", "item", F.col("mass").cast("bigint").alias("mass")))

# ---- more draws

query("uniform_draws_cdf", o.q(o.P2, o.LINE, MEDIAN, o.cdf(), tail=o.DRAWS))(lambda s, d: draw.uniform(index(s, d), line_boxes(s), chooser="cdf"))
query("uniform_draws_merged", o.q(o.P2, o.LINE, MORTON, o.uniform(True), tail=o.DRAWS))(lambda s, d: draw.uniform(index(s, d, "morton"), line_boxes(s), merge=True))
query("uniform_draws_fast_rng")(lambda s, d: draw.uniform(index(s, d), line_boxes(s), mode="fast"))
query("weighted_cumulative", o.q(o.P2, o.LINE, MEDIAN, o.cumulative(), tail=o.DRAWS))(lambda s, d: draw.weighted(index(s, d), line_boxes(s), inner="cumulative"))
query("distinct_draws", o.q(o.P2, o.LINE, MEDIAN, o.scan(), "f AS (SELECT * FROM draws QUALIFY row_number() OVER (PARTITION BY qid, pid ORDER BY draw) = 1)", tail="SELECT qid, draw, pid, row_number() OVER (PARTITION BY qid ORDER BY draw) - 1 AS draw_distinct FROM f QUALIFY row_number() OVER (PARTITION BY qid ORDER BY draw) <= 10"))(lambda s, d: draw.distinct(draw.uniform(index(s, d), line_boxes(s), boundary_scan=True), 10).select("qid", "draw", "pid", F.col("draw_distinct").cast("bigint").alias("draw_distinct")))
query("range_then_draw_uniform", o.q(o.P2, o.LINE, MEDIAN, o.ranged(False), tail=o.DRAWS))(lambda s, d: baselines.range_then_draw(index(s, d), line_boxes(s)))
query("range_then_draw_weighted", o.q(o.P2, o.LINE, MEDIAN, o.ranged(True), tail=o.DRAWS))(lambda s, d: baselines.range_then_draw(index(s, d), line_boxes(s), mass="w"))

WIDE = {2: bx.LINE_BOXES[2], 6: bx.LINE_BOXES[6]}
for _start in ("root", "lca"):
    for _mass in ("n", "w"):
        query(f"descent_{_start}_{'uniform' if _mass == 'n' else 'weighted'}", o.q(o.P2, o.boxes(WIDE, K), MEDIAN, o.descent(11, _mass == "w", _start), tail=o.DRAWS))(lambda s, d, a=_start, m=_mass: baselines.random_descent(index(s, d), bx.boxes(s, WIDE, K), mass=m, start=a))
query("descent_packed", o.q(o.P2, o.boxes(WIDE, K), TREES["packed"], o.descent(4, False, "lca"), tail=o.DRAWS))(lambda s, d: baselines.random_descent(index(s, d, "packed"), bx.boxes(s, WIDE, K), start="lca"))
query("buffer_draws")(lambda s, d: baselines.tree_buffer(index(s, d), line_boxes(s), size=128))
query("buffer_draws_fixed")(lambda s, d: baselines.tree_buffer(index(s, d), line_boxes(s), refill=False, size=8))
query("buffer_draws_frontier")(lambda s, d: baselines.tree_buffer(index(s, d), line_boxes(s), frontier_level=6))
query("buffer_draws_packed")(lambda s, d: baselines.tree_buffer(index(s, d, "packed"), line_boxes(s)))
query("buffer_refills")(lambda s, d: baselines.refills(index(s, d), line_boxes(s, 1000)))
query("prebuilt_draws")(lambda s, d: baselines.from_sample(baselines.prebuilt_sample(pts.lineitem_plane(s, d), 0.05), line_boxes(s), 2))
query("stock_sample_draws")(lambda s, d: baselines.stock_sample(pts.lineitem_plane(s, d), line_boxes(s), 2))

# ---- lines

INTERVALS = {1: ((500, 3000),), 2: ((0, 100000),), 3: ((900000, 900001),)}
LINE1 = "p AS (SELECT doc_id AS pid, n_chars AS c0, doc_id % 7 AS w FROM documents), line AS (SELECT row_number() OVER (ORDER BY c0, pid) - 1 AS pos, * FROM p), spans AS (SELECT qid, k, min(pos) AS s, max(pos) + 1 AS t FROM boxes JOIN line ON c0 BETWEEN lo0 AND hi0 GROUP BY qid, k)"


def docs_line(spark, sf):
    return kept(spark, ("docs-line", sf), lambda: line.sorted_line(pts.docs_line(spark, sf).withColumn("w", F.col("pid") % 7)))


query("line_uniform", o.q(o.boxes(INTERVALS, 50), LINE1, "js AS (SELECT *, unnest(range(0, k)) AS j FROM spans)", tail="SELECT qid, j AS draw, pid, c0, w FROM js JOIN line ON pos = s + " + o.u("'1'", "'place'", "qid", "j") + " % (t - s)"))(lambda s, d: line.line_uniform(docs_line(s, d), bx.boxes(s, INTERVALS, 50)))
query("dyadic_nodes", o.q(o.boxes(INTERVALS, 50), LINE1, tail="SELECT CAST(v AS INTEGER) AS level, pos >> CAST(v AS BIGINT) AS block, CAST(sum(w) AS BIGINT) AS wsum FROM line, range(0, 11) r(v) GROUP BY 1, 2"))(lambda s, d: line.dyadic_nodes(docs_line(s, d), 10))
query("dyadic_split", o.q(o.boxes(INTERVALS, 50), LINE1, "b AS (SELECT qid, CAST(v AS INTEGER) AS level, CAST(1 AS BIGINT) << v AS size, i AS block FROM spans, range(0, 12) r(v), range(0, 2048) x(i) WHERE (i << v) >= s AND ((i + 1) << v) <= t AND NOT (((i >> 1) << (v + 1)) >= s AND (((i >> 1) + 1) << (v + 1)) <= t))", tail="SELECT qid, level, block FROM b"))(lambda s, d: line.dyadic_pieces(line.ranks(docs_line(s, d), bx.boxes(s, INTERVALS, 50)), 11).select("qid", "level", "block"))
_LINE_DRAWS = (o.boxes(INTERVALS, 50), LINE1, "js AS (SELECT qid, qid AS run, unnest(range(0, k)) AS j FROM spans)", "ends AS (SELECT qid AS run, s, t FROM spans)")
_ON_LINE = "SELECT qid, j AS draw, pid, c0, w FROM spot JOIN line USING (pos)"
for _f in (line.line_weighted_dyadic, line.line_weighted_alias_per_node, line.line_weighted_grouped):
    query(_f.__name__, o.q(*_LINE_DRAWS, o.dyadic("line", "ends", "js"), tail=_ON_LINE) if _f is line.line_weighted_dyadic else o.q(*_LINE_DRAWS, o.per_node("line"), tail=_ON_LINE) if _f is line.line_weighted_alias_per_node else None)(lambda s, d, f=_f: f(docs_line(s, d), bx.boxes(s, INTERVALS, 50)))

# ---- hybrid, levels, blocks, shards

query("hybrid_timeline")(lambda s, d: hybrid.timeline(index(s, d), line_boxes(s), [50, 200, 1000, 5000, 20000, 100000]))
query("hybrid_draws")(lambda s, d: hybrid.hybrid_draw(index(s, d), bx.boxes(s, {2: bx.LINE_BOXES[2]}, 40)))


def _store(spark, sf, build=layouts.morton) -> LevelStore:
    """Events in five batches by time, a seventeenth of them deleted."""

    def make():
        p = pts.events_plane(spark, sf)
        store = LevelStore(spark, "pid bigint, c0 bigint, c1 bigint, w bigint", 2, base=max(64, p.count() // 8), growth=4, leaf_size=LEAF, build=build)
        for b in range(5):
            store.insert(p.where((F.col("c0") >= b * 6 * 86400) & (F.col("c0") < (b + 1) * 6 * 86400)), b)
        store.delete(p.where(F.col("pid") % 17 == 0).select("pid"))
        return store

    return kept(spark, ("store", sf, build.__name__), make)


EVENT = {1: bx.EVENT_BOX, 2: ((0, 2600000), (0, 60000))}
query("level_sizes")(lambda s, d: s.createDataFrame([(v, _store(s, d).size(v)) for v in _store(s, d).levels()], "level int, n bigint"))
query("level_union", o.q(o.EVENTS, tail="SELECT * FROM p WHERE pid % 17 <> 0 AND c0 >= 0 AND c0 < 30 * 86400"))(lambda s, d: _store(s, d).union())
query("level_draws")(lambda s, d: _store(s, d).draw(bx.boxes(s, EVENT, K)))
query("level_draws_weighted")(lambda s, d: _store(s, d).draw(bx.boxes(s, EVENT, K), mass="w"))
query("level_draws_median")(lambda s, d: _store(s, d, layouts.median).draw(bx.boxes(s, EVENT, K)))
query("level_law", o.q(o.EVENTS, o.boxes(EVENT, K), tail="SELECT qid, count(*) AS points, CAST(sum(w) AS BIGINT) AS weight FROM p JOIN boxes ON " + o.holds() + " WHERE pid % 17 <> 0 AND c0 >= 0 AND c0 < 30 * 86400 GROUP BY qid"))(lambda s, d: in_box(_store(s, d).union(), bx.boxes(s, EVENT, K), 2).groupBy("qid").agg(F.count("*").alias("points"), F.sum("w").alias("weight")))
_SHARD = "sh AS (SELECT (pos * 8) // (SELECT count(*) FROM p) AS shard, l.* FROM layout l)"
query("shard_route", o.q(o.P2, o.LINE, MEDIAN, _SHARD, f"sb AS (SELECT shard, {o._bounds(2)} FROM sh GROUP BY shard)", tail="SELECT qid, shard FROM boxes JOIN sb n ON " + o._rel(2, "n")[0]))(lambda s, d: shards.shard_route(index(s, d), line_boxes(s), 8))
query("shard_masses", o.q(o.P2, o.LINE, MEDIAN, o.cover(), _SHARD, tail="SELECT qid, shard, count(*) AS mass FROM cover JOIN sh ON pos >= lo AND pos < hi GROUP BY 1, 2"))(lambda s, d: shards.shard_masses(index(s, d), line_boxes(s), 8))
query("shard_scatter")(lambda s, d: shards.shard_scatter(index(s, d), line_boxes(s), 8))
_PLACES = f"runs AS (SELECT qid, lo, hi FROM cover), {o.alias('top', '(SELECT qid, lo, hi - lo AS m FROM runs)', 'qid', 'lo', 'm')}, js AS (SELECT qid, unnest(range(0, k * 3 + 32)) AS j FROM boxes), {o.drawn('pick', 'js', 'top', 'qid', 'run')}"
query("batched_blocks", o.q(o.P2, o.LINE, MEDIAN, o.cover(), _PLACES, tail="SELECT CAST((r.lo + " + o.u("'1'", "'place'", "k.qid", "k.j") + " % (r.hi - r.lo)) // 1024 AS BIGINT) AS block, count(*) AS places FROM pick k JOIN runs r ON r.qid = k.qid AND r.lo = k.item GROUP BY 1"))(lambda s, d: blocks.touched_blocks(blocks.planned_places(index(s, d), line_boxes(s)), 1024))
query("batched_draws", o.q(o.P2, o.LINE, MEDIAN, o.uniform(), tail=o.DRAWS))(lambda s, d: blocks.batched_draw(index(s, d), line_boxes(s)))
query("block_reservoir")(lambda s, d: blocks.block_reservoir(index(s, d), line_boxes(s)))
query("block_reservoir_weighted")(lambda s, d: blocks.block_reservoir(index(s, d), line_boxes(s), mass="w"))
query("block_reservoir_distinct")(lambda s, d: blocks.block_reservoir(index(s, d), line_boxes(s), replacement=False))

# ---- statistics and estimates

query("law_uniform", o.q(o.P2, o.LINE, tail="SELECT qid, pid, round(1.0 / count(*) OVER (PARTITION BY qid), 12) AS p FROM boxes JOIN p ON " + o.holds()))(lambda s, d: stats.law(pts.lineitem_plane(s, d), line_boxes(s), 2).withColumn("p", F.round("p", 12)))


@query("exact_law_of_cover", o.q(o.P2, o.LINE, tail="SELECT qid, pid, CAST(w AS BIGINT) AS w, CAST(sum(w) OVER (PARTITION BY qid) AS BIGINT) AS total FROM boxes JOIN p ON " + o.holds()))
def exact_law_of_cover(spark, sf):
    """Chance of each point through the cover (mass of run over all, times weight over mass), given acceptance: w / total."""
    idx, b = index(spark, sf), line_boxes(spark)
    c = cover(idx, b)
    held = idx.layout.join(c.select("qid", F.col("lo").alias("from"), F.col("hi").alias("to")), (F.col("pos") >= F.col("from")) & (F.col("pos") < F.col("to"))).join(F.broadcast(b), "qid").where(Box(2).holds())
    return held.select("qid", "pid", "w", F.sum("w").over(Window.partitionBy("qid")).alias("total"))


BIG = {1: bx.LINE_BOXES[1], 2: bx.LINE_BOXES[2]}


def _chi(method):
    def f(spark, sf):
        idx, b = index(spark, sf), bx.boxes(spark, BIG, 2000)
        mass, rows = method(idx, b)
        return stats.chi_p(stats.chi_square(rows, stats.law(pts.lineitem_plane(spark, sf), b, 2, mass)))

    return f


query("chi_square_uniform")(_chi(lambda i, b: ("n", draw.uniform(i, b, mode="fast"))))
query("chi_square_weighted")(_chi(lambda i, b: ("w", draw.weighted(i, b, mode="fast"))))
query("chi_square_descent")(_chi(lambda i, b: ("n", baselines.random_descent(i, b.where("qid = 2"), mode="fast", start="lca"))))


def _overlap(one, two):
    def f(spark, sf):
        idx, b = index(spark, sf), bx.boxes(spark, BIG, 400)
        n = in_box(pts.lineitem_plane(spark, sf), b, 2).groupBy("qid").agg(F.count("*").alias("box_points"))
        return stats.overlap(one(idx, b), two(idx, b), n)

    return f


query("overlap_independent")(_overlap(lambda i, b: draw.uniform(i, b, 1, "fast"), lambda i, b: draw.uniform(i, b, 2, "fast")))
query("overlap_fixed_buffers")(_overlap(lambda i, b: baselines.tree_buffer(i, b, 1, "fast", False, 16), lambda i, b: baselines.tree_buffer(i, b, 1, "fast", False, 16)))
query("serial_correlation")(lambda s, d: stats.serial(draw.uniform(index(s, d), bx.boxes(s, BIG, 1000), mode="fast"), "c0"))
query("rng_spent")(lambda s, d: stats.spent(index(s, d), draw.uniform(index(s, d), line_boxes(s, 100), mode="fast"), line_boxes(s, 100), 3))

UNIFORM = o.q(o.P2, o.LINE, MEDIAN, o.scan(), tail="")


def _sql(tail: str) -> str:
    return UNIFORM + tail


def scans(spark, sf):
    return draw.uniform(index(spark, sf), line_boxes(spark), boundary_scan=True)


query("progressive_avg", _sql("SELECT qid, draw + 1 AS n, round(avg(c0) OVER w, 4) AS mean FROM draws WINDOW w AS (PARTITION BY qid ORDER BY draw)"))(lambda s, d: online.running(scans(s, d), "c0").select("qid", "n", F.round("mean", 4).alias("mean")))
query("sum_estimate", _sql("SELECT qid, round(avg(c0) * any_value(n), 2) AS sum_estimate, any_value(n) AS count FROM draws JOIN (SELECT qid, count(*) AS n FROM boxes JOIN p ON " + o.holds() + " GROUP BY qid) USING (qid) GROUP BY qid"))(lambda s, d: online.totals(scans(s, d), "c0", in_box(pts.lineitem_plane(s, d), line_boxes(s), 2).groupBy("qid").agg(F.count("*").alias("box_points"))).withColumn("sum_estimate", F.round("sum_estimate", 2)))
query("importance_sum")(lambda s, d: online.importance(draw.weighted(index(s, d), line_boxes(s, 200), mode="fast"), "c0", in_box(pts.lineitem_plane(s, d), line_boxes(s), 2).groupBy("qid").agg(F.sum("w").alias("box_weight"))))
query("stop_at_width")(lambda s, d: online.until_width(online.running(draw.uniform(index(s, d), line_boxes(s, 400), mode="fast"), "c0"), 200000.0))
query("group_estimate", _sql("SELECT qid, yr, count(*) AS n, round(avg(w), 6) AS mean FROM (SELECT *, c1 // 365 AS yr FROM draws) GROUP BY ROLLUP (qid, yr)"))(lambda s, d: online.groups(scans(s, d).withColumn("yr", F.call_function("div", F.col("c1"), F.lit(365).cast("bigint"))), ["yr"], "w").withColumn("mean", F.round("mean", 6)))
query("thin_map", _sql("SELECT qid, draw, pid, c0, c1, w, 1 AS tries, c0 // 1000000 AS tx, c1 // 250 AS ty FROM draws QUALIFY row_number() OVER (PARTITION BY qid, c0 // 1000000, c1 // 250 ORDER BY draw) <= 2"))(lambda s, d: apps.thin(scans(s, d), 0, 0, 1000000, 250, 2))


def _grid(spark):
    return spark.range(16).select(F.col("id").alias("g"), (F.col("id") % 4 * 2500000).cast("double").alias("x"), (F.floor(F.col("id") / 4) * 600).cast("double").alias("y"))


query("kde_grid", _sql("SELECT qid, g, round(avg(exp(-(pow((c0 - (g % 4) * 2500000) / 1000000.0, 2) + pow((c1 - (g // 4) * 600) / 250.0, 2)) / 2)), 9) AS density FROM draws, range(0, 16) r(g) GROUP BY 1, 2"))(lambda s, d: apps.kde(scans(s, d), _grid(s), 1000000.0, 250.0).withColumn("density", F.round("density", 9)))
query("moran", _sql("SELECT a.qid, count(*) AS pairs, round(avg((a.w - m) * (b.w - m)) / any_value(s2), 6) AS i FROM draws a JOIN draws b ON a.qid = b.qid AND a.draw <> b.draw AND abs(a.c0 - b.c0) <= 500000 AND abs(a.c1 - b.c1) <= 500000 JOIN (SELECT qid, avg(w) AS m, var_pop(w) AS s2 FROM draws GROUP BY qid) s ON s.qid = a.qid GROUP BY a.qid"))(lambda s, d: apps.moran(scans(s, d), "w", 500000).withColumn("i", F.round("i", 6)))
query("variogram", _sql("SELECT a.qid, least(greatest(abs(a.c0 - b.c0), abs(a.c1 - b.c1)) * 4 // 500001, 3) AS bin, count(*) AS pairs, round(avg((a.w - b.w) * (a.w - b.w)) / 2, 6) AS gamma FROM draws a JOIN draws b ON a.qid = b.qid AND a.draw <> b.draw AND abs(a.c0 - b.c0) <= 500000 AND abs(a.c1 - b.c1) <= 500000 GROUP BY 1, 2"))(lambda s, d: apps.variogram(scans(s, d), "w", 500000, 4).withColumn("gamma", F.round("gamma", 6)))
query("kriging_grid")(lambda s, d: apps.kriging(scans(s, d), "w", _grid(s), 100.0, 1000000.0))
query("scan_statistic", o.q(o.P2, o.GRID, "r AS (SELECT qid, count(*) AS n, CAST(sum(w) AS BIGINT) AS hits FROM boxes JOIN p ON " + o.holds() + " GROUP BY qid)", "t AS (SELECT count(*) AS an, CAST(sum(w) AS BIGINT) AS aw FROM p)", tail="SELECT qid, n, hits, round(CASE WHEN hits > aw * n / an::DOUBLE THEN hits * ln(hits / (aw * n / an::DOUBLE)) + (aw - hits) * ln((aw - hits) / (aw - aw * n / an::DOUBLE)) ELSE 0 END, 6) AS llr FROM r, t"))(lambda s, d: apps.scan(pts.lineitem_plane(s, d), bx.boxes(s, bx.grid_bounds())).withColumn("llr", F.round("llr", 6)))
query("minibatches", _sql("SELECT qid, draw, draw // 5 AS batch, draw % 3 AS fold FROM draws"))(lambda s, d: apps.minibatches(scans(s, d), 5, 3).select("qid", "draw", "batch", "fold"))
query("recommend_sites")(lambda s, d: apps.recommend(draw.weighted(index(s, d, "median", "orders_plane"), bx.boxes(s, {1: bx.ORDER_BOX}, 500), mode="fast"), 10))

# ---- experiments


for _d in range(2, 8):
    _b = ((25000 * 100, 80000 * 100), (600, 1900), (10, 40), (2, 8), (2, 6), (400, 1600), (20, 80))[:_d]
    query(f"dims_d{_d}", o.q(o.space(_d), o.boxes({1: _b}, K), tail="SELECT qid, count(*) AS n, CAST(sum(w) AS BIGINT) AS w FROM boxes JOIN p ON " + o.holds(_d) + " GROUP BY qid"))(lambda s, d, n=_d, b=_b: tightness(index(s, d, "median", "lineitem_space", LEAF, n), bx.boxes(s, {1: b}, K)).select("qid", F.col("box_points").alias("n"), F.col("box_weight").alias("w")))
    query(f"dims_draws_d{_d}", o.q(o.space(_d), o.boxes({1: _b}, K), o.median(LEAF, _d), o.uniform(False, _d), tail=o.DRAWS.replace("c0, c1", ", ".join(f"c{i}" for i in range(_d)))))(lambda s, d, n=_d, b=_b: draw.uniform(index(s, d, "median", "lineitem_space", LEAF, n), bx.boxes(s, {1: b}, K)))
    query(f"dims_embedding_d{_d}", "SELECT CAST(1 AS BIGINT) AS qid, count(*) AS n FROM embeddings WHERE " + " AND ".join(f"floor((CAST(embedding[{i + 1}] AS DOUBLE) + 1) * 32768) BETWEEN 29491 AND 36044" for i in range(_d)))(lambda s, d, n=_d: tightness(index(s, d, "median", "embedding_space", LEAF, n), bx.boxes(s, {1: ((29491, 36044),) * n}, K)).select("qid", F.col("box_points").alias("n")))


@query("online_average")
def online_average(spark, sf):
    """Error of the running average by method: independent cover draws, descent, and one prebuilt sample."""
    idx, b = index(spark, sf), bx.boxes(spark, {2: bx.LINE_BOXES[2]}, 1000)
    truth = in_box(pts.lineitem_plane(spark, sf), b, 2).groupBy("qid").agg(F.avg("c0").alias("truth"))
    parts = {"cover": draw.uniform(idx, b, mode="fast"), "descent": baselines.random_descent(idx, b, mode="fast", start="lca"), "prebuilt": baselines.from_sample(baselines.prebuilt_sample(pts.lineitem_plane(spark, sf), 0.02), b, 2)}
    out = None
    for name, rows in parts.items():
        got = online.running(rows, "c0", [10, 50, 100, 500, 1000]).join(truth, "qid").select(F.lit(name).alias("method"), "n", (F.abs(F.col("mean") - F.col("truth")) / F.col("truth")).alias("error"))
        out = got if out is None else out.unionByName(got)
    return out


@query("index_sizes")
def index_sizes(spark, sf):
    """Logical bytes by point set and layout: raw, nodes, leaf aliases, dyadic tree, buffers."""
    rows = []
    for name in ("lineitem_plane", "orders_plane", "events_plane"):
        for kind in ("median", "morton", "packed"):
            idx = index(spark, sf, kind, name)
            for label, kw in (("uniform", {}), ("combined", {"weighted": True}), ("dual", {"weighted": True, "dual": True}), ("buffered", {"buffer": layouts.BUFFER})):
                b = stats.logical_bytes(idx, **kw)
                rows.append((name, kind, label, b["raw"], b["total"], b["total"] / b["raw"]))
    return spark.createDataFrame(rows, "points string, layout string, method string, raw bigint, total bigint, ratio double")


@query("selectivity_and_ratio")
def selectivity_and_ratio(spark, sf):
    """Cover size and exact refusal over shares of the extent and ratios of sides, by layout."""
    out = None
    for kind in ("median", "morton", "packed"):
        t = tightness(index(spark, sf, kind), bx.boxes(spark, bx.grid_bounds(ratios=(1, 2, 4, 8, 16, 32, 64)))).withColumn("layout", F.lit(kind))
        t = t.withColumn("refused", F.when(F.col("cover_points") > 0, 1 - F.col("box_points") / F.col("cover_points")))
        out = t if out is None else out.unionByName(t)
    return out


@query("draws_by_k", o.q(o.P2, o.LINE, MEDIAN, o.cover(), "a AS (SELECT qid, count(*) AS m, CAST(coalesce(sum(hi - lo) FILTER (NOT interior), 0) AS BIGINT) AS scanned, CAST(sum(hi - lo) AS BIGINT) AS cm FROM cover GROUP BY qid), b AS (SELECT qid, count(*) AS bm FROM boxes JOIN p ON " + o.holds() + " GROUP BY qid)", tail="SELECT qid, k, round(2 * m + 3 * k * cm / bm::DOUBLE, 6) AS cover, 2 * m + scanned + 3 * k AS scan, 2 * m + bm + k AS range_then_draw, round((SELECT max(level) FROM nodes) * (SELECT count(*) FROM p) * k / bm::DOUBLE, 6) AS descent FROM a JOIN b USING (qid), (SELECT CAST(unnest([1, 10, 100, 1000, 10000]) AS BIGINT) AS k)"))
def draws_by_k(spark, sf):
    """Random numbers used by k for cover, boundary scan and range query (units as in the timeline)."""
    idx, b = index(spark, sf), line_boxes(spark)
    cost = stats.alias_cost(idx, b).join(draw.expected_refusal(idx, b), "qid").where("box_mass > 0")
    ks = F.explode(F.array(*[F.lit(k).cast("bigint") for k in (1, 10, 100, 1000, 10000)]))
    rows = cost.withColumn("k", ks)
    return rows.select("qid", "k", F.round(2 * F.col("m") + 3 * F.col("k") * F.col("cover_mass") / F.col("box_mass"), 6).alias("cover"), (2 * F.col("m") + F.col("scanned") + 3 * F.col("k")).alias("scan"), (2 * F.col("m") + F.col("box_mass") + F.col("k")).alias("range_then_draw"), F.round(F.lit(idx.depth * idx.n) * F.col("k") / F.col("box_mass"), 6).alias("descent"))


METHODS = {
    "cover": lambda i, b: draw.uniform(i, b, mode="fast"), "boundary_scan": lambda i, b: draw.uniform(i, b, mode="fast", boundary_scan=True),
    "range_then_draw": lambda i, b: baselines.range_then_draw(i, b, mode="fast"),
    "combined": lambda i, b: draw.weighted(i, b, mode="fast"), "dual": lambda i, b: draw.weighted(i, b, mode="fast", inner="dual"),
}


def experiment(spark, sf, methods: tuple[str, ...], n: int = layouts.N_BOXES, k: int = layouts.K, leaf: int = layouts.LEAF, share: float = layouts.SHARE) -> DataFrame:
    """n boxes of a share of the points, k draws each, by method: boxes with draws, draws, candidates and seconds."""
    idx = index(spark, sf, "median", "lineitem_plane", leaf)
    b = kept(spark, ("generated", sf, n, k, share), lambda: written(bx.generated(pts.lineitem_plane(spark, sf), n, share, k=k), "boxes"))
    rows = []
    for name in methods:
        start = time.perf_counter()
        got = METHODS[name](idx, b).agg(F.count("*"), F.sum("tries"), F.countDistinct("qid")).first()
        rows.append((name, int(got[2]), int(got[0]), int(got[1] or 0), time.perf_counter() - start))
    return spark.createDataFrame(rows, "method string, boxes bigint, draws bigint, candidates bigint, seconds double")


SWEPT = {"eighths": (2, 4, 8), "k": (10, 100, 1000), "share": (0.0001, 0.001, 0.01), "ratio": (1.0, 8.0, 64.0)}


def sweep(spark, sf, axis: str, n: int = 20, methods: tuple[str, ...] = ("cover", "boundary_scan", "range_then_draw")) -> DataFrame:
    """Draws of n generated boxes while one parameter moves, the others at eighths 8, k 100, share 0.01, ratio 1.

    eighths is the share of the line items that are indexed, chosen by a hash, so 8 is all of them.  Counted are the
    nodes of the covers, the draws, the candidates and the seconds without the build of the index.
    """
    rows = []
    for x in SWEPT[axis]:
        at = {"eighths": 8, "k": 100, "share": 0.01, "ratio": 1.0} | {axis: x}
        p = kept(spark, ("eighths", sf, at["eighths"]), lambda m=at["eighths"]: written(pts.lineitem_plane(spark, sf).where(F.pmod(F.xxhash64("pid"), F.lit(8)) < m), "points"))
        idx = index(spark, sf) if at["eighths"] == 8 else kept(spark, ("swept", sf, at["eighths"]), lambda: layouts.median(p, 2, LEAF))
        b = written(bx.generated(p, n, at["share"], at["ratio"], k=at["k"]), "boxes")
        nodes = cover(idx, b).count()
        for name in methods:
            start = time.perf_counter()
            got = METHODS[name](idx, b).agg(F.count("*"), F.sum("tries"), F.countDistinct("qid")).first()
            rows.append((name, idx.n, at["k"], at["share"], at["ratio"], int(got[2]), nodes, int(got[0]), int(got[1] or 0), time.perf_counter() - start))
    return spark.createDataFrame(rows, "method string, points bigint, k int, share double, ratio double, boxes bigint, cover_nodes bigint, draws bigint, candidates bigint, seconds double")


for _axis, _name in (("eighths", "points"), ("k", "draws"), ("share", "share"), ("ratio", "ratio")):
    query(f"effect_of_{_name}")(lambda s, d, axis=_axis: sweep(s, d, axis))

query("default_experiment")(lambda s, d: experiment(s, d, ("cover", "boundary_scan", "range_then_draw")))
query("default_experiment_weighted")(lambda s, d: experiment(s, d, ("combined", "dual"), n=50))


@query("updates_mix")
def updates_mix(spark, sf, rounds: int = 10, mixes: tuple[int, ...] = (5,)):
    """Inserts and queries, mixes of ten, on a preloaded store, by tree: seconds of each and rows written for each row."""
    p = pts.events_plane(spark, sf)
    box, rows = bx.boxes(spark, {1: bx.EVENT_BOX}, K), []
    for build in (layouts.morton, layouts.median):
        for inserts_of_ten in mixes:
            store = LevelStore(spark, "pid bigint, c0 bigint, c1 bigint, w bigint", 2, base=max(64, p.count() // 8), growth=4, leaf_size=LEAF, build=build)
            store.insert(p.where(F.pmod("pid", F.lit(5)) > 0), 0)
            spent, left = {"insert": 0.0, "query": 0.0}, p.where(F.pmod("pid", F.lit(5)) == 0)
            for i in range(rounds):
                start = time.perf_counter()
                kind = "insert" if i * inserts_of_ten % 10 < inserts_of_ten else "query"
                if kind == "insert":
                    store.insert(left.where(F.pmod(F.floor(F.col("pid") / 5), F.lit(rounds)) == i), i + 1)
                else:
                    store.draw(box, mode="fast").count()
                spent[kind] += time.perf_counter() - start
            rows.append((build.__name__, inserts_of_ten, 10 - inserts_of_ten, spent["insert"], spent["query"], store.write_amplification()))
    return spark.createDataFrame(rows, "layout string, inserts int, queries int, insert_seconds double, query_seconds double, write_amplification double")


@query("build_seconds")
def build_seconds(spark, sf):
    """Seconds to build each layout of the line items, and bytes of its stored tables."""
    rows = []
    p = kept(spark, ("points", sf), lambda: written(pts.lineitem_plane(spark, sf), "points"))
    for kind in ("median", "median_sharded", "morton", "packed"):
        start = time.perf_counter()
        idx = getattr(layouts, kind)(p, 2, layouts.LEAF)
        rows.append((kind, idx.n, time.perf_counter() - start, stored_bytes(idx.layout), stored_bytes(idx.nodes), stored_bytes(p)))
    return spark.createDataFrame(rows, "layout string, points bigint, seconds double, layout_bytes bigint, node_bytes bigint, raw_bytes bigint")


@query("box_generator")
def box_generator(spark, sf):
    """Realised share of points of generated boxes."""
    p = pts.lineitem_plane(spark, sf)
    b = bx.generated(p, 100, 0.01)
    return in_box(p, b, 2).groupBy("qid").agg(F.count("*").alias("n"))


@query("arrivals_by_window", "SELECT CAST(count(*) AS BIGINT) AS n, CAST(floor(epoch(ts) / 432000) AS BIGINT) AS slot FROM events GROUP BY 2")
def arrivals_by_window(spark, sf):
    rows = inserts.arrivals(spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")), "ts")
    return rows.select("n", F.floor(F.unix_timestamp("window.start") / 432000).cast("bigint").alias("slot"))


@query("cover_by_table_function", o.q(o.P2, o.LINE, MEDIAN, o.cover(), tail="SELECT qid, node, lo, hi, interior FROM cover"))
def cover_by_table_function(spark, sf):
    surface.register(spark, index(spark, sf), "lines")
    line_boxes(spark).createOrReplaceTempView("line_boxes")
    return spark.sql(surface.cover_sql("lines", "line_boxes", 2))


def entry(spark: SparkSession, sf: str) -> DataFrame:
    """Uniform draws from boxes over the line items by the median-split tree."""
    return draw.uniform(index(spark, sf), line_boxes(spark, 100))
