"""Methods to compare with: range then draw, random descent, node buffers, prebuilt samples, stock sampling."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import alias
from ..functions.geometry import Box, meets
from ..functions.rng import below
from ..plans.layouts import BUFFER, Index
from ..plans.storage import kept, written
from .cover import _nodes, cover, in_box, lca, small_levels
from .draw import _columns, child_alias, points_of, until_filled



def range_then_draw(idx: Index, boxes: DataFrame, seed: int = 1, mode: str = "portable", mass: str = "n") -> DataFrame:
    """Fetches all points of a box, numbers them by position and draws numbers (or through an alias by weight)."""
    d = idx.d
    own = boxes.select("qid", *(f"{m}{i}" for i in range(d) for m in ("lo", "hi")))
    held = written(in_box(idx.layout.select("pos", *(f"c{i}" for i in range(d)), "w"), own, d).select("qid", "pos", "w"), "range")
    js = boxes.select("qid", "k").where("k > 0").withColumn("j", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("k") - 1)))
    if mass == "w":
        rows = alias.draw(js, alias.build_sql(held, "qid", "pos", "w"), "qid", seed, ["qid", "j"], "range", mode).withColumnRenamed("item", "pos")
    else:
        numbered = held.withColumn("_n", F.row_number().over(Window.partitionBy("qid").orderBy("pos")) - 1)
        sizes = held.groupBy("qid").agg(F.count("*").alias("_m"))
        rows = js.join(sizes, "qid").withColumn("_n", below(F.col("_m"), seed, "qid", "j", purpose="range", mode=mode)).join(numbered.select("qid", "_n", "pos"), ["qid", "_n"])
    return points_of(idx, rows.select("qid", "j", "pos")).select("qid", F.col("j").alias("draw"), "pid", *(f"c{i}" for i in range(d)), "w", F.lit(1).cast("bigint").alias("tries"))


def descent_steps(idx: Index, mass: str) -> DataFrame:
    """child_alias with the level of the parent, and with children as structs of node, kids (their own children) and box.

    Sorted by level, so that a step reads its own level; built once for an index.
    """
    box = [f"b_{m}{i}" for i in range(idx.d) for m in ("lo", "hi")]

    def build() -> DataFrame:
        table = child_alias(idx, mass)
        kids = table.groupBy("parent").agg(F.first("slots").alias("kids")).withColumnRenamed("parent", "_p")
        facts = idx.nodes.select("node", "level", *box).join(kids, F.col("node") == F.col("_p"), "left")
        one, other = (facts.select(F.col("node").alias(f"_{c}"), F.struct("node", "kids", *box).alias(f"{c}_facts"), *extra) for c, extra in (("item", [(F.col("level") - 1).alias("level")]), ("alias", [])))
        rows = table.join(one, F.col("item") == F.col("_item")).join(other, F.col("alias") == F.col("_alias"))
        rows = rows.select("level", "parent", "slot", "own", "total", F.col("item_facts").alias("item"), F.col("alias_facts").alias("alias"))
        return written(rows.repartitionByRange("level", "parent").sortWithinPartitions("level", "parent"), "descent-steps")

    return kept(idx.layout.sparkSession, ("steps", mass, idx.token), build)


def descent_rows(idx: Index, js: DataFrame, boxes: DataFrame, start: DataFrame | None, seed: int, mode: str, mass: str = "cnt") -> DataFrame:
    """Candidates (qid, j) walked from the start node, a node refused on the way being null; adds the steps taken.

    One join for each level of the tree: the ``small_levels`` share one broadcast, the others are shuffled, each level by
    itself.
    """
    table, d = descent_steps(idx, mass), idx.d
    own = F.broadcast(boxes.select("qid", *(f"{m}{i}" for i in range(d) for m in ("lo", "hi"))))
    if start is None:
        start = boxes.select("qid").join(F.broadcast(idx.nodes.where("level = 0").select("node")))
    start = start.select("qid", "node")
    first = table.join(F.broadcast(start.select(F.col("node").alias("parent")).distinct()), "parent", "left_semi").groupBy("parent").agg(F.count("*").alias("kids"))
    start = start.join(F.broadcast(first), F.col("node") == F.col("parent"), "left").drop("parent")  # a row for each box
    rows = js.join(start, "qid")
    rows = rows.join(own, "qid") if "lo0" not in js.columns else rows
    rows = rows.withColumn("steps", F.lit(0).cast("bigint"))
    small = small_levels(idx)
    for level in range(idx.depth):
        top = level + 1 < small
        cells = table.where(F.col("level") < small - 1 if top else F.col("level") == level).select(F.col("parent").alias("_parent"), F.col("slot").alias("_slot"), "own", "total", "item", "alias")
        cells = F.broadcast(cells) if top else cells
        number = lambda what: F.concat(F.lit(what), F.col("steps").cast("string"))
        rows = rows.withColumn("_at", below(F.col("kids"), seed, "qid", "j", purpose=number("child"), mode=mode))
        rows = rows.join(cells, (F.col("node") == F.col("_parent")) & (F.col("_at") == F.col("_slot")), "left")
        coin = below(F.col("total"), seed, "qid", "j", purpose=number("coin"), mode=mode)
        moved = F.col("_parent").isNotNull()
        rows = rows.withColumn("_to", F.when(coin < F.col("own"), F.col("item")).otherwise(F.col("alias"))).withColumns({f"b_{m}{i}": F.col(f"_to.b_{m}{i}") for i in range(d) for m in ("lo", "hi")})
        rows = rows.withColumns({"node": F.when(~moved, F.col("node")).when(meets(d), F.col("_to.node")), "kids": F.when(~moved, F.col("kids")).otherwise(F.col("_to.kids")), "steps": F.col("steps") + moved.cast("bigint")})
        rows = rows.drop("_at", "_parent", "_slot", "own", "total", "item", "alias", "_to", *(f"b_{m}{i}" for i in range(d) for m in ("lo", "hi")))
    return rows.drop("kids")


def _leaf_place(idx: Index, rows: DataFrame, seed: int, mode: str, mass: str) -> DataFrame:
    if mass == "w":
        from .draw import leaf_alias

        leaves = leaf_alias(idx)
        return alias.draw(rows.where("node is not null").withColumnRenamed("node", "leaf"), leaves, "leaf", seed, ["qid", "j"], "leaf", mode).withColumnRenamed("item", "pos")
    rows = rows.join(_nodes(idx, ["node", "lo", "cnt", "is_leaf"]).where("is_leaf").select("node", F.col("lo").alias("_lo"), F.col("cnt").alias("_cnt")), "node")
    return rows.withColumn("pos", F.col("_lo") + below(F.col("_cnt"), seed, "qid", "j", purpose="leaf", mode=mode)).drop("_lo", "_cnt")


def _share(idx: Index, boxes: DataFrame, start: DataFrame | None, mass: str) -> DataFrame:
    """(qid, rate): mass of the box over the mass where descents start."""
    m = F.sum("w") if mass == "w" else F.count("*")
    held = in_box(idx.layout, boxes, idx.d).groupBy("qid").agg(m.alias("m"))
    column = F.col("wsum") if mass == "w" else F.col("cnt")
    node = idx.nodes.select("node", column.alias("t"))
    base = start.join(node, "node") if start is not None else held.select("qid").join(F.broadcast(idx.nodes.where("level = 0").select(column.alias("t"))))
    return held.join(base.select("qid", "t"), "qid").select("qid", (F.col("m") / F.col("t")).alias("rate"))


def random_descent(idx: Index, boxes: DataFrame, seed: int = 1, mode: str = "portable", mass: str = "n", start: str = "root") -> DataFrame:
    """Walks from the root (or the lowest covering node) to a point by counts or weights, refusing when out of the box.

    The chances along a path multiply to the point's own, so what is accepted follows the box.
    """
    from_node = written(lca(idx, boxes), "lca") if start == "lca" else None
    by = "w" if mass == "w" else "cnt"

    def propose(js: DataFrame) -> DataFrame:
        rows = descent_rows(idx, js, boxes, from_node, seed, mode, by).where("node is not null")
        return _leaf_place(idx, rows, seed, mode, by).withColumn("test", F.lit(False))

    return until_filled(idx, boxes, _share(idx, boxes, from_node, mass), propose, None)


def buffers(idx: Index, nodes: DataFrame, size: int = BUFFER, epochs: int = 1, seed: int = 1, mode: str = "portable") -> DataFrame:
    """(node, slot, pid.. ): prebuilt draws of each node, slot counting over epochs of size entries."""
    rows = nodes.select("node", "lo", F.col("hi").alias("to")).withColumn("slot", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(size * epochs - 1).cast("bigint"))))
    rows = rows.withColumn("pos", F.col("lo") + below(F.col("to") - F.col("lo"), seed, "node", "slot", purpose="buffer", mode=mode))
    return points_of(idx, rows.select("node", "slot", "pos"))


def tree_buffer(idx: Index, boxes: DataFrame, seed: int = 1, mode: str = "portable", refill: bool = True, size: int = BUFFER, frontier_level: int | None = None) -> DataFrame:
    """Draws served from node buffers through a frontier of coarse nodes.

    Queries come in the order of qid.  Each candidate picks a frontier node by count and takes its next
    entry: with refill, entries go on from where earlier queries stopped (a spent buffer is drawn anew,
    which is what entry number ``slot`` beyond ``size`` stands for); without, every query starts at the
    first entry and wraps around, so queries over the same nodes repeat each other.

    Boxes that are short of draws get further rounds, in which candidates and entries go on from where the
    round before stopped, until every box with a point in it is full.  Later rounds do not wrap around, as
    a fixed buffer may hold no point of a box.
    """
    covered = cover(idx, boxes)
    if frontier_level is not None:
        shift = F.greatest(F.floor(F.log2(F.col("node") + F.lit(0.5))).cast("int") - frontier_level, F.lit(0))
        up = covered.select("qid", F.call_function("shiftright", F.col("node"), shift).alias("node")).distinct()
        covered = up.join(idx.nodes.select("node", "lo", "hi", "wsum"), "node").withColumn("interior", F.lit(False))
    covered = written(covered.select("qid", "node", "lo", "hi", "interior"), "frontier")
    items = covered.select("qid", "node", (F.col("hi") - F.col("lo")).alias("m"))
    d = idx.d
    rate = in_box(idx.layout, boxes, d).groupBy("qid").agg(F.count("*").alias("a")).join(items.groupBy("qid").agg(F.sum("m").alias("b")), "qid").select("qid", (F.col("a") / F.col("b")).alias("rate"))
    table = written(alias.build_sql(items, "qid", "node", "m"), "frontier_alias")
    spans = idx.nodes.select("node", F.col("lo").alias("n_lo"), F.col("hi").alias("n_hi"))
    own = boxes.select("qid", *(f"{m}{i}" for i in range(d) for m in ("lo", "hi")))
    keys = ["node"] if refill else ["node", "qid"]
    order = Window.partitionBy(*keys).orderBy("qid", "j") if refill else Window.partitionBy(*keys).orderBy("j")
    rank = Window.partitionBy("qid").orderBy("j")
    todo = boxes.select("qid", "k").join(rate, "qid").withColumns({"got": F.lit(0).cast("bigint"), "start": F.lit(0).cast("bigint"), "last": F.lit(-1).cast("bigint")})
    done = spent = None
    while True:
        todo = written(todo.withColumn("cand", F.ceil((F.col("k") - F.col("got")) * 1.5 / F.col("rate")) + 32), "todo")
        js = todo.withColumn("j", F.explode(F.sequence(F.col("start"), F.col("start") + F.col("cand") - 1)))
        rows = alias.draw(js.select("qid", "k", "got", "last", "j"), table, "qid", seed, ["qid", "j"], "frontier", mode).withColumnRenamed("item", "node")
        use = F.row_number().over(order) - 1
        if spent is None:
            rows = rows.withColumn("use", use.cast("bigint"))
        else:
            rows = rows.join(spent, keys, "left").withColumn("use", (use + F.coalesce("spent", F.lit(0))).cast("bigint")).drop("spent")
        uses = written(rows, "uses")
        rows = uses.withColumn("slot", F.col("use") if refill or spent is not None else F.col("use") % size)
        rows = rows.join(spans, "node").withColumn("pos", F.col("n_lo") + below(F.col("n_hi") - F.col("n_lo"), seed, "node", "slot", purpose="buffer", mode=mode))
        rows = points_of(idx, rows).join(F.broadcast(own), "qid").where(Box(d).holds())
        rows = rows.withColumn("draw", F.col("got") + F.row_number().over(rank).cast("bigint") - 1).where("draw < k").withColumn("tries", F.col("j") - F.coalesce(F.lag("j").over(rank), F.col("last")))
        found = written(rows.select(*_columns(idx), "j"), "accepted")
        done = found.select(*_columns(idx)) if done is None else done.unionByName(found.select(*_columns(idx)))
        more = found.groupBy("qid").agg(F.count("*").alias("more"), F.max("j").alias("newest"))
        todo = todo.join(more, "qid", "left").withColumn("got", F.col("got") + F.coalesce("more", F.lit(0))).where("got < k")
        todo = todo.select("qid", "k", "rate", "got", (F.col("start") + F.col("cand")).alias("start"), F.coalesce("newest", "last").alias("last"))
        todo = written(todo, "todo")
        if todo.isEmpty():
            return done
        now = uses.groupBy(*keys).agg((F.max("use") + 1).alias("spent"))
        spent = written(now if spent is None else now.union(spent).groupBy(*keys).agg(F.max("spent").alias("spent")), "spent")


def refills(idx: Index, boxes: DataFrame, size: int = BUFFER, **kw) -> DataFrame:
    """(node, used, refills): entries used and buffers drawn anew by tree_buffer over these boxes."""
    covered = cover(idx, boxes)
    use = covered.join(boxes.select("qid", "k"), "qid").withColumn("share", F.col("k") * (F.col("hi") - F.col("lo")) / F.sum(F.col("hi") - F.col("lo")).over(Window.partitionBy("qid")))
    return use.groupBy("node").agg(F.ceil(F.sum("share")).alias("used")).withColumn("refills", F.floor(F.col("used") / size))


def prebuilt_sample(points: DataFrame, fraction: float, seed: int = 1) -> DataFrame:
    """One fixed keyed sample for all boxes: cheap, and the same points again for every query."""
    return points.where(F.xxhash64(F.lit(seed), F.col("pid")).bitwiseAND(F.lit((1 << 30) - 1)) < int(fraction * (1 << 30)))


def from_sample(sample: DataFrame, boxes: DataFrame, d: int) -> DataFrame:
    """The rows of a fixed sample inside each box, in order of pid, up to k."""
    rows = in_box(sample, boxes, d).withColumn("draw", F.row_number().over(Window.partitionBy("qid").orderBy("pid")) - 1)
    return rows.where("draw < k").select("qid", "draw", "pid", *(f"c{i}" for i in range(d)), "w")


def stock_sample(points: DataFrame, boxes: DataFrame, d: int, seed: int = 1) -> DataFrame:
    """What Spark offers by itself: a random order of each box's points, cut at k; without replacement."""
    rows = in_box(points, boxes, d).withColumn("_r", below(F.lit(1 << 40), seed, "qid", "pid", purpose="stock", mode="fast"))
    rows = rows.withColumn("draw", F.row_number().over(Window.partitionBy("qid").orderBy("_r", "pid")) - 1)
    return rows.where("draw < k").select("qid", "draw", "pid", *(f"c{i}" for i in range(d)), "w")
