"""From boxes to runs of positions: covers, merged covers, lowest covering nodes, and their costs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import Box, inside
from ..plans.layouts import Index
from ..plans.storage import kept

BROADCAST_NODES = 200_000


def _nodes(idx: Index, columns: list[str]) -> DataFrame:
    """Node columns; broadcast only while the node table is small (its rows are bounded by 2n / leaf size)."""
    rows = idx.nodes.select(*columns)
    return F.broadcast(rows) if 2 * idx.n <= BROADCAST_NODES * max(idx.leaf_size, 1) else rows


def small_levels(idx: Index) -> int:
    """How many levels, from the root down, hold at most BROADCAST_NODES nodes together."""
    sizes = kept(idx.nodes.sparkSession, ("level-sizes", idx.token), lambda: {r["level"]: r["count"] for r in idx.nodes.groupBy("level").count().collect()})
    held = 0
    for level in range(idx.depth + 1):
        held += sizes.get(level, 0)
        if held > BROADCAST_NODES:
            return level
    return idx.depth + 1


def _box_columns(d: int, node: str = "b_") -> list[str]:
    return [f"{node}{m}{i}" for i in range(d) for m in ("lo", "hi")]


def cover(idx: Index, boxes: DataFrame, shape: Box | None = None) -> DataFrame:
    """(qid, node, lo, hi, wsum, interior): the nodes that cover each box, level by level from the root.

    A node inside the box is taken whole, one outside is dropped, one in between is opened; a leaf in
    between is a boundary run.  Rows that are settled pass through the joins of deeper levels.
    """
    shape = shape or Box(idx.d)
    own = [c for c in boxes.columns if c not in ("qid", "k")]
    facts = ["node", "parent", "level", "lo", "hi", "wsum", "is_leaf", *_box_columns(idx.d)]
    # a box's own columns are named as node columns are, so the node's get a prefix of their own
    nodes = _nodes(idx, facts).select("node", "parent", "level", F.col("lo").alias("n_lo"), F.col("hi").alias("n_hi"), "wsum", "is_leaf", *_box_columns(idx.d))
    held = ["node", "n_lo", "n_hi", "wsum", "state"]
    state = F.when(shape.inside(), 1).when(F.col("is_leaf"), 2).otherwise(0)
    front = boxes.select("qid", *own).join(F.broadcast(nodes.where("level = 0")), shape.meets()).withColumn("state", state).select("qid", *own, *held)
    child = nodes.select(F.col("node").alias("c_node"), F.col("parent").alias("c_parent"), *(F.col(c).alias(f"c_{c}") for c in ("n_lo", "n_hi", "wsum", "is_leaf")), *_box_columns(idx.d))
    for _ in range(idx.depth):
        met = front.join(child, (F.when(F.col("state") == 0, F.col("node")) == F.col("c_parent")) & shape.meets(), "left")
        met = met.where("state > 0 or c_node is not null").withColumn("c_state", F.when(shape.inside(), 1).when(F.col("c_is_leaf"), 2).otherwise(0))
        opened = F.col("state") == 0
        front = met.select("qid", *own, *(F.when(opened, F.col(f"c_{c}")).otherwise(F.col(c)).alias(c) for c in held))
    return front.select("qid", "node", F.col("n_lo").alias("lo"), F.col("n_hi").alias("hi"), "wsum", (F.col("state") == 1).alias("interior"))


def merge_adjacent(covered: DataFrame, whole: bool = False) -> DataFrame:
    """(qid, run, lo, hi, interior, pieces): neighbours joined, of equal kind or (whole) of any; uniform draws only."""
    order = Window.partitionBy("qid").orderBy("lo")
    kind = F.lit(True) if whole else F.col("interior")
    breaks = (F.lag("hi").over(order).eqNullSafe(F.col("lo"))) & (F.lag(kind).over(order).eqNullSafe(kind))
    runs = covered.withColumn("run", F.sum((~breaks).cast("bigint")).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return runs.groupBy("qid", "run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.min("interior").alias("interior"), F.count("*").alias("pieces"))


def lca(idx: Index, boxes: DataFrame) -> DataFrame:
    """(qid, node, level): the deepest node above every leaf that meets the box."""
    shape, own = Box(idx.d), [c for c in boxes.columns if c not in ("qid", "k")]
    nodes, small = idx.nodes.select("node", "parent", "level", *_box_columns(idx.d)), small_levels(idx)
    front = boxes.select("qid", *own).join(F.broadcast(nodes.where("level = 0")), shape.meets()).select("qid", *own, "node", "level")
    child = nodes.select(F.col("node").alias("c_node"), F.col("parent").alias("c_parent"), F.col("level").alias("c_level"), *_box_columns(idx.d))
    for step in range(idx.depth):
        top = step + 1 < small  # these levels share one broadcast
        below = child.where(F.col("c_level") < small if top else F.col("c_level") == step + 1)
        below = F.broadcast(below) if top else below
        met = front.join(below, (F.when(F.col("level") == step, F.col("node")) == F.col("c_parent")) & shape.meets(), "left")
        only = F.count("c_node").over(Window.partitionBy("qid")) == 1
        met = met.withColumn("_only", only)
        front = met.select("qid", *own, F.when(F.col("_only"), F.col("c_node")).otherwise(F.col("node")).alias("node"), F.when(F.col("_only"), F.col("c_level")).otherwise(F.col("level")).alias("level")).dropDuplicates(["qid"])
    return front.select("qid", "node", "level")


def in_box(points: DataFrame, boxes: DataFrame, d: int) -> DataFrame:
    """Points joined with the boxes that hold them (boxes are few and broadcast)."""
    return points.join(F.broadcast(boxes), Box(d).holds())


def tightness(idx: Index, boxes: DataFrame) -> DataFrame:
    """(qid, m_interior, m_boundary, cover_points, box_points, cover_weight, box_weight)."""
    c = cover(idx, boxes).groupBy("qid").agg(F.sum(F.col("interior").cast("bigint")).alias("m_interior"), F.sum((~F.col("interior")).cast("bigint")).alias("m_boundary"), F.sum(F.col("hi") - F.col("lo")).alias("cover_points"), F.sum("wsum").alias("cover_weight"))
    r = in_box(idx.layout, boxes, idx.d).groupBy("qid").agg(F.count("*").alias("box_points"), F.sum("w").alias("box_weight"))
    zero = lambda x: F.coalesce(x, F.lit(0)).cast("bigint").alias(x)
    return boxes.select("qid").join(c, "qid", "left").join(r, "qid", "left").select("qid", *map(zero, ("m_interior", "m_boundary", "cover_points", "box_points", "cover_weight", "box_weight")))


def cost_model(idx: Index, boxes: DataFrame) -> DataFrame:
    """(qid, visited, m, k, cost): nodes met, runs, draws, and their sum, the bound of the framework."""
    shape = Box(idx.d)
    visited = boxes.join(_nodes(idx, ["node", *_box_columns(idx.d), *_box_columns(idx.d, "p_")]), shape.meets())
    visited = visited.where(~inside(idx.d, "p_")).groupBy("qid").agg(F.count("*").alias("visited"))
    m = cover(idx, boxes).groupBy("qid").agg(F.count("*").alias("m"))
    out = boxes.select("qid", "k").join(visited, "qid", "left").join(m, "qid", "left").na.fill(0)
    return out.withColumn("cost", F.col("visited") + F.col("m") + F.col("k"))
