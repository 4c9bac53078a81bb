"""Independent draws from boxes: choose a run, choose a place in it, fetch it, test it.

All functions take many boxes at once and return (qid, draw, pid, c*, w, tries): draw counts from 0, tries
is the number of candidates spent on it.  Draws are with replacement.  A query's candidates j = 0, 1, ..
come from one keyed stream; its draws are the first k accepted in that order, whatever the rounds.  Each
round is sized by what is still missing and the share expected to be accepted, up to ``MOST`` candidates of a
box.  After ``ROUNDS`` rounds the boxes that still miss draws are finished without refusals, or found empty
(no rows); a method that cannot do that goes on until every box is full.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import alias
from ..functions.geometry import Box
from ..functions.rng import below
from ..plans.layouts import Index, touched
from ..plans.storage import kept, written
from .cover import cover, merge_adjacent

ROUNDS = 6
MOST = 1 << 20
SLACK = 1.2


def _block(idx: Index, pos: Column) -> Column:
    return F.call_function("div", pos, F.lit(idx.block or 1).cast("bigint"))


def points_of(idx: Index, places: DataFrame) -> DataFrame:
    """Joins rows that hold pos with the layout; of a stored layout only the blocks they touch are read."""
    if idx.block:
        places = written(places, "places")
    part = touched(idx, places.select(_block(idx, F.col("pos")).alias("block")))
    return places.join(part.select("pos", "pid", *(f"c{i}" for i in range(idx.d)), "w"), "pos")


def _columns(idx: Index) -> list[str]:
    return ["qid", "draw", "pid", *(f"c{i}" for i in range(idx.d)), "w", "tries"]


def until_filled(idx: Index, boxes: DataFrame, rate: DataFrame, propose: Callable[[DataFrame], DataFrame], finish: Callable[[DataFrame], DataFrame] | None) -> DataFrame:
    """First k accepted candidates of each box; propose maps (qid, j) to rows with pos and test (bool).

    Without finish, boxes of a positive rate must hold a point.
    """
    todo = boxes.join(rate, "qid").where("rate > 0").withColumns({"got": F.lit(0).cast("bigint"), "start": F.lit(0).cast("bigint"), "last": F.lit(-1).cast("bigint")})
    done: DataFrame | None = None
    own = [c for c in boxes.columns if c not in ("qid", "k")]
    rounds = 0
    while rounds < ROUNDS or finish is None:
        rounds += 1
        size = F.least(F.ceil((F.col("k") - F.col("got")) * SLACK / F.col("rate")) + 16, F.lit(MOST).cast("bigint"))
        js = todo.where("got < k").withColumn("j", F.explode(F.sequence(F.col("start"), F.col("start") + size - 1)))
        rows = points_of(idx, propose(js.select("qid", "j", "k", "got", "last", *own)))
        found = rows.where(F.col("test") | Box(idx.d).holds()).select("qid", "j", "k", "got", "last", "pid", *(f"c{i}" for i in range(idx.d)), "w")
        rank = Window.partitionBy("qid").orderBy("j")
        found = found.withColumn("draw", F.col("got") + F.row_number().over(rank) - 1).where("draw < k")
        found = written(found.withColumn("tries", F.col("j") - F.coalesce(F.lag("j").over(rank), F.col("last"))), "accepted")
        done = found if done is None else done.unionByName(found)
        more = found.groupBy("qid").agg(F.count("*").alias("more"), F.max("j").alias("newest"))
        next_start = F.col("start") + size
        todo = todo.where("got < k").join(more, "qid", "left").withColumn("more", F.coalesce("more", F.lit(0)))
        todo = todo.withColumns({"start": next_start, "rate": F.greatest((F.col("got") + F.col("more")) / next_start, F.col("rate") / 8), "last": F.coalesce("newest", "last"), "got": F.col("got") + F.col("more")}).drop("more", "newest")
        todo = written(todo, "todo")
        if todo.where("got < k").isEmpty():
            return done.select(*_columns(idx))
    rest = finish(todo.where("got < k").select(*boxes.columns)).join(todo.select("qid", "got"), "qid").where("draw >= got").drop("got")
    return done.select(*_columns(idx)).unionByName(rest.select(*_columns(idx)))


def expected_rate(idx: Index, boxes: DataFrame, covered: DataFrame, mass: str = "n") -> DataFrame:
    """(qid, rate): share of the cover's mass in the box, boundary leaves by the share of their box that lies in it."""
    d = idx.d
    share = F.lit(1.0)
    for i in range(d):
        common = F.least(F.col(f"b_hi{i}"), F.col(f"hi{i}")) - F.greatest(F.col(f"b_lo{i}"), F.col(f"lo{i}")) + 1
        share = share * F.greatest(common, F.lit(0)) / (F.col(f"b_hi{i}") - F.col(f"b_lo{i}") + 1)
    tight = idx.nodes.where("is_leaf").select("node", *(f"b_{m}{i}" for i in range(d) for m in ("lo", "hi")))
    own = boxes.select("qid", *(f"{m}{i}" for i in range(d) for m in ("lo", "hi")))
    rows = covered.withColumnsRenamed({"lo": "from", "hi": "to"}).join(tight, "node", "left").join(F.broadcast(own), "qid")
    m = F.col("wsum") if mass == "w" else F.col("to") - F.col("from")
    inside = F.when(F.col("interior"), 1.0).otherwise(F.greatest(share, F.lit(0.02)))
    return rows.groupBy("qid").agg((F.sum(m * inside) / F.sum(m)).alias("rate"))


def items_of(runs: DataFrame, mass: str) -> DataFrame:
    """Runs as alias items: item is the first position, mass the number of points or their weight."""
    m = F.col("wsum") if mass == "w" else F.col("hi") - F.col("lo")
    return runs.select("qid", F.col("lo").alias("item"), F.col("hi").alias("to"), m.cast("bigint").alias("mass"), "interior", *(["node"] if "node" in runs.columns else []))


def _choose(js: DataFrame, items: DataFrame, seed: int, mode: str, chooser: str) -> DataFrame:
    if chooser == "cdf":
        return alias.by_cumulative(js, items, "qid", "mass", "item", seed, ["qid", "j"], "run", mode)
    table = alias.build_sql(items, "qid", "item", "mass")
    return alias.draw(js, table, "qid", seed, ["qid", "j"], "run", mode).join(items, ["qid", "item"])


def uniform(idx: Index, boxes: DataFrame, seed: int = 1, mode: str = "portable", chooser: str = "alias", merge: bool = False, boundary_scan: bool = False) -> DataFrame:
    """Uniform draws through the cover of any layout.

    chooser 'cdf' takes one number for run and place together.  merge joins neighbouring runs of one kind.
    boundary_scan reads the boundary leaves first and refuses nothing.
    """
    covered = written(cover(idx, boxes), "cover")
    if boundary_scan:
        return scanned(idx, boxes, covered, seed, mode)
    runs = merge_adjacent(covered) if merge else covered
    items = written(items_of(runs, "n"), "items")

    def propose(js: DataFrame) -> DataFrame:
        rows = _choose(js, items, seed, mode, chooser)
        place = F.col("rest") if chooser == "cdf" else below(F.col("to") - F.col("item"), seed, "qid", "j", purpose="place", mode=mode)
        return rows.withColumn("pos", F.col("item") + place).withColumn("test", F.col("interior"))

    return until_filled(idx, boxes, expected_rate(idx, boxes, covered), propose, lambda left: scanned(idx, left, None, seed, mode))


def boundary_points(idx: Index, boxes: DataFrame, covered: DataFrame) -> DataFrame:
    """(qid, pos, w) of the points of boundary leaves that lie in the box."""
    rows = covered.where(~F.col("interior"))
    edges = rows.select("qid", F.col("node").alias("leaf"))
    part = touched(idx, rows.select(F.explode(F.sequence(_block(idx, F.col("lo")), _block(idx, F.col("hi") - 1))).alias("block")))
    own = boxes.select("qid", *(f"{m}{i}" for i in range(idx.d) for m in ("lo", "hi")))
    return part.join(edges.join(F.broadcast(own), "qid"), "leaf").where(Box(idx.d).holds()).select("qid", "pos", "w")


def scanned(idx: Index, boxes: DataFrame, covered: DataFrame | None, seed: int, mode: str, mass: str = "n", chooser: str = "alias", find: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Draws without refusal: interior runs and single boundary points in one alias table.

    find maps rows of chosen runs to rows with pos; by default runs are walked down the tree.
    """
    covered = covered if covered is not None else written(cover(idx, boxes), "cover")
    m = F.col("wsum") if mass == "w" else F.col("hi") - F.col("lo")
    runs = covered.where("interior").select("qid", F.col("lo").alias("item"), F.col("hi").alias("to"), m.cast("bigint").alias("mass"), "node")
    edge = boundary_points(idx, boxes, covered)
    single = edge.select("qid", F.col("pos").alias("item"), (F.col("pos") + 1).alias("to"), (F.col("w") if mass == "w" else F.lit(1)).cast("bigint").alias("mass"), F.lit(None).cast("bigint").alias("node"))
    items = written(runs.unionByName(single), "items")
    js = boxes.select("qid", "k").where("k > 0").withColumn("j", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("k") - 1)))
    rows = _choose(js, items, seed, mode, chooser)
    if mass == "w" and find:
        single = rows.where("node is null").select("qid", "j", F.col("item").alias("pos"))
        rows = single.unionByName(find(rows.where("node is not null")).select("qid", "j", "pos"))
    elif mass == "w":
        rows = descend(idx, rows.withColumnRenamed("item", "first"), seed, mode).withColumn("pos", F.coalesce("pos", "first"))
    else:
        rows = rows.withColumn("pos", F.col("item") + below(F.col("to") - F.col("item"), seed, "qid", "j", purpose="place", mode=mode))
    return points_of(idx, rows).select("qid", F.col("j").alias("draw"), "pid", *(f"c{i}" for i in range(idx.d)), "w", F.lit(1).cast("bigint").alias("tries"))


def child_alias(idx: Index, mass: str = "w") -> DataFrame:
    """Alias table over the children of each inner node; built once for an index."""
    weight = F.col("wsum") if mass == "w" else F.col("cnt")
    return kept(idx.layout.sparkSession, ("child", mass, idx.token), lambda: written(alias.build_sql(idx.nodes.where("level > 0").select("parent", "node", weight.alias("m")), "parent", "node", "m"), "child-alias"))


def leaf_alias(idx: Index) -> DataFrame:
    """Alias table over the points of each leaf; built once for an index."""
    return kept(idx.layout.sparkSession, ("leaf", idx.token), lambda: written(alias.build_sql(idx.layout, "leaf", "pos", "w"), "leaf-alias"))


def descend(idx: Index, rows: DataFrame, seed: int, mode: str, mass: str = "w") -> DataFrame:
    """Walks rows (qid, j, node) down to a leaf by the child tables and on to a point: adds pos, null without a node."""
    table = child_alias(idx, mass)
    sizes = table.groupBy("parent").agg(F.first("slots").alias("_slots"))
    cells = table.select("parent", F.col("slot").alias("_slot"), "own", F.col("total").alias("_total"), F.col("item").alias("_item"), F.col("alias").alias("_alias"))
    small = 2 * idx.n <= 200_000 * max(idx.leaf_size, 1)
    hint = F.broadcast if small else (lambda x: x)
    for level in range(idx.depth):
        rows = rows.join(hint(sizes), F.col("node") == F.col("parent"), "left").drop("parent")
        rows = rows.withColumn("_at", below(F.col("_slots"), seed, "qid", "j", purpose=f"child{level}", mode=mode))
        rows = rows.join(hint(cells), (F.col("node") == F.col("parent")) & (F.col("_at") == F.col("_slot")), "left").drop("parent")
        coin = below(F.col("_total"), seed, "qid", "j", purpose=f"coin{level}", mode=mode)
        rows = rows.withColumn("node", F.when(F.col("_item").isNull(), F.col("node")).when(coin < F.col("own"), F.col("_item")).otherwise(F.col("_alias"))).drop("_slots", "_at", "_slot", "own", "_total", "_item", "_alias")
    if mass != "w":
        span = idx.nodes.where("is_leaf").select("node", F.col("lo").alias("_lo"), F.col("cnt").alias("_cnt"))
        rows = rows.join(hint(span), "node", "left")
        return rows.withColumn("pos", F.col("_lo") + below(F.col("_cnt"), seed, "qid", "j", purpose="leaf", mode=mode)).drop("_lo", "_cnt")
    leaves = leaf_alias(idx)
    sizes = leaves.groupBy("leaf").agg(F.first("slots").alias("_slots"))
    rows = rows.join(sizes.withColumnRenamed("leaf", "node"), "node", "left").withColumn("_at", below(F.col("_slots"), seed, "qid", "j", purpose="leaf", mode=mode))
    held = leaves.select(F.col("leaf").alias("node"), F.col("slot").alias("_at"), "own", F.col("total").alias("_total"), F.col("item").alias("_item"), F.col("alias").alias("_alias"))
    rows = rows.join(held, ["node", "_at"], "left")
    coin = below(F.col("_total"), seed, "qid", "j", purpose="leafcoin", mode=mode)
    return rows.withColumn("pos", F.when(coin < F.col("own"), F.col("_item")).otherwise(F.col("_alias"))).drop("_slots", "_at", "own", "_total", "_item", "_alias")


def weighted(idx: Index, boxes: DataFrame, seed: int = 1, mode: str = "portable", inner: str = "combined", chooser: str = "alias", boundary_scan: bool = False) -> DataFrame:
    """Draws in proportion to weight.

    inner says how a point of the chosen run is found: 'combined' walks the same tree by alias tables,
    'dual' a dyadic tree over the positions, 'cumulative' inverts the running weight.
    """
    from .line import dyadic_draw, running_draw

    covered = written(cover(idx, boxes).where("wsum > 0"), "cover")
    find = {"combined": lambda rows: descend(idx, rows.drop("item"), seed, mode), "dual": lambda rows: dyadic_draw(idx, rows, seed, mode), "cumulative": lambda rows: running_draw(idx, rows, seed, mode)}[inner]
    if boundary_scan:
        return scanned(idx, boxes, covered, seed, mode, "w", chooser, None if inner == "combined" else find)
    items = written(items_of(covered, "w"), "items")

    def propose(js: DataFrame) -> DataFrame:
        return find(_choose(js, items, seed, mode, chooser).withColumn("test", F.col("interior")))

    return until_filled(idx, boxes, expected_rate(idx, boxes, covered, "w"), propose, lambda left: scanned(idx, left, None, seed, mode, "w"))


def distinct(draws: DataFrame, k: int) -> DataFrame:
    """The first k different points of each query's draws: draws without replacement."""
    first = Window.partitionBy("qid", "pid").orderBy("draw")
    rows = draws.withColumn("_f", F.row_number().over(first)).where("_f = 1").drop("_f")
    return rows.withColumn("draw_distinct", F.row_number().over(Window.partitionBy("qid").orderBy("draw")) - 1).where(F.col("draw_distinct") < k)


def expected_refusal(idx: Index, boxes: DataFrame, mass: str = "n") -> DataFrame:
    """(qid, cover_mass, box_mass): the exact share refused is 1 - box_mass / cover_mass."""
    covered = cover(idx, boxes)
    m = F.col("wsum") if mass == "w" else F.col("hi") - F.col("lo")
    total = covered.groupBy("qid").agg(F.sum(m).cast("bigint").alias("cover_mass"))
    inner = covered.where("interior").select("qid", m.cast("bigint").alias("m"))
    edge = boundary_points(idx, boxes, covered).select("qid", (F.col("w") if mass == "w" else F.lit(1)).cast("bigint").alias("m"))
    held = inner.union(edge).groupBy("qid").agg(F.sum("m").alias("box_mass"))
    return total.join(held, "qid", "left").select("qid", "cover_mass", F.coalesce("box_mass", F.lit(0)).cast("bigint").alias("box_mass"))
