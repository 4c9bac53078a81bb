"""Linear layouts and their trees.

A layout orders the points so that each tree node is one run of positions [lo, hi).  Layout rows are
(pos, leaf, pid, c*, w); node rows are (node, parent, level, lo, hi, cnt, wsum, is_leaf, b_lo*, b_hi*,
p_lo*, p_hi*): the tight box of the node's points and its parent's (the root's parent box is unbounded).
"""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, DataFrameWriter, Window
from pyspark.sql import functions as F

from ..functions.geometry import cell, hilbert, interleaved
from .storage import positions, settled, shared_dir, written

LEAF, BUFFER, FANOUT, K, N_BOXES, SHARE = 256, 128, 25, 1000, 1000, 0.001
_FAR = 1 << 62
#: Layouts of more points than this are stored in blocks of positions, at most MOST_BLOCKS of at least BLOCK_ROWS.
PRUNE_FROM = 1 << 20
BLOCK_ROWS, MOST_BLOCKS = 1 << 16, 4096
#: Nodes of at most this many points are split to the end in one task.
SUBTREE = 1 << 18


@dataclass
class Index:
    """A layout with its nodes; block is the number of positions in a folder of the stored layout, if it has any."""

    kind: str
    d: int
    leaf_size: int
    n: int
    depth: int
    layout: DataFrame
    nodes: DataFrame
    block: int | None = None
    token: str = field(default_factory=lambda: uuid.uuid4().hex)

    def save(self, path: str) -> None:
        """Layout sorted by position in files, nodes beside it, and a small description."""
        _in_order(self.layout, self.block).mode("overwrite").parquet(f"{path}/layout")
        self.nodes.write.mode("overwrite").parquet(f"{path}/nodes")
        meta = json.dumps({"kind": self.kind, "d": self.d, "leaf_size": self.leaf_size, "n": self.n, "depth": self.depth, "block": self.block})
        self.layout.sparkSession.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")

    @staticmethod
    def open(spark, path: str) -> Index:
        meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
        return Index(layout=spark.read.parquet(f"{path}/layout"), nodes=spark.read.parquet(f"{path}/nodes"), **meta)

    def register(self, name: str) -> None:
        self.layout.createOrReplaceTempView(f"{name}_layout")
        self.nodes.createOrReplaceTempView(f"{name}_nodes")


def _in_order(layout: DataFrame, block: int | None) -> DataFrameWriter:
    """Writes a layout sorted by position, in a folder for each block of positions."""
    writer = layout.repartitionByRange("pos").sortWithinPartitions("pos").write
    return writer.partitionBy("block") if block else writer


def touched(idx: Index, places: DataFrame, most: int = 512) -> DataFrame:
    """The layout, without the blocks that places (block) do not touch if these are few enough to name."""
    if idx.block is None:
        return idx.layout
    found = [r[0] for r in places.select("block").distinct().limit(most + 1).collect()]
    return idx.layout if len(found) > most else idx.layout.where(F.col("block").isin(found))


def _axes(d: int) -> list[str]:
    return [f"c{i}" for i in range(d)]


def _bounds(d: int) -> list:
    return [f(f"c{i}").alias(f"b_{m}{i}") for i in range(d) for m, f in (("lo", F.min), ("hi", F.max))]


def _with_parent_boxes(nodes: DataFrame, d: int) -> DataFrame:
    up = nodes.select(F.col("node").alias("_n"), *(F.col(f"b_{m}{i}").alias(f"p_{m}{i}") for i in range(d) for m in ("lo", "hi")))
    out = nodes.join(up, F.col("parent") == F.col("_n"), "left").drop("_n")
    return out.withColumns({f"p_{m}{i}": F.coalesce(F.col(f"p_{m}{i}"), F.lit(-_FAR if m == "lo" else _FAR)) for i in range(d) for m in ("lo", "hi")})


def _finish(kind: str, layout: DataFrame, nodes: DataFrame, d: int, leaf_size: int) -> Index:
    nodes = nodes.withColumns({"cnt": F.col("hi") - F.col("lo")})
    nodes = written(_with_parent_boxes(nodes, d), f"{kind}-nodes")
    found = nodes.agg(F.max("level"), F.max("hi")).first()
    depth, n = found[0] or 0, found[1] or 0
    layout = layout.select("pos", "leaf", "pid", *_axes(d), "w")
    if n <= PRUNE_FROM:
        return Index(kind, d, leaf_size, n, depth, written(layout, f"{kind}-layout"), nodes)
    block = max(BLOCK_ROWS, -(-n // MOST_BLOCKS))
    layout = layout.withColumn("block", F.call_function("div", F.col("pos"), F.lit(block).cast("bigint")))
    spark = layout.sparkSession
    path = f"{shared_dir(spark)}/{kind}-layout-{uuid.uuid4().hex[:12]}"
    _in_order(layout, block).parquet(path)
    return Index(kind, d, leaf_size, n, depth, spark.read.schema(layout.schema).parquet(path), nodes, block)


def _leaves(layout: DataFrame, d: int, *also: str) -> DataFrame:
    """Run, weight and box of each leaf; also names columns that are the same for all points of a leaf."""
    return layout.groupBy("leaf", *also).agg(F.min("pos").alias("lo"), (F.max("pos") + 1).alias("hi"), F.sum("w").alias("wsum"), *_bounds(d))


def _aggregate(rows: DataFrame, d: int) -> DataFrame:
    """Runs, weights and boxes of nodes from rows of leaves that carry node, parent and level."""
    merged = [f(f"b_{m}{i}").alias(f"b_{m}{i}") for i in range(d) for m, f in (("lo", F.min), ("hi", F.max))]
    return rows.groupBy("node").agg(F.first("parent").alias("parent"), F.first("level").alias("level"), F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("wsum").alias("wsum"), F.max(F.col("node") == F.col("leaf")).alias("is_leaf"), *merged)


def median(points: DataFrame, d: int = 2, leaf_size: int = LEAF) -> Index:
    """Median-split tree by exact ranks of (coordinate, pid), axes in turn; children of node x are 2x and 2x+1.

    The shape depends on the number of points alone, so ties cannot stop it.  While nodes hold more than ``SUBTREE``
    points, a level is one range-partitioned sort by node, coordinate and pid: a node's points follow each other
    there, so positions give the ranks.  Smaller nodes are split to the end in one task each.
    """
    n = points.count()
    top, size = 0, n
    while size - 1 > max(SUBTREE, leaf_size):
        top, size = top + 1, (size + 1) // 2
    depth = top
    while size > leaf_size:
        depth, size = depth + 1, (size + 1) // 2

    def build() -> DataFrame:
        rows = points.withColumns({"node": F.lit(1).cast("bigint"), "lo": F.lit(0).cast("bigint"), "hi": F.lit(n).cast("bigint")})
        for level in range(top):
            rows = positions(rows, ["node", f"c{level % d}", "pid"], "_at")
            middle = F.col("lo") + F.call_function("div", F.col("hi") - F.col("lo") + 1, F.lit(2).cast("bigint"))
            rows = rows.withColumn("_mid", middle).withColumn("_left", F.col("_at") < F.col("_mid"))
            rows = rows.withColumns({
                "node": F.col("node") * 2 + F.when(F.col("_left"), 0).otherwise(1),
                "lo": F.when(F.col("_left"), F.col("lo")).otherwise(F.col("_mid")), "hi": F.when(F.col("_left"), F.col("_mid")).otherwise(F.col("hi")),
            }).drop("_left", "_mid", "_at")
        return _subtrees(rows.withColumn("level", F.lit(top)).drop("hi"), d, leaf_size)

    layout = settled(points.sparkSession, "median-rows", build)
    return _finish("median", layout, _binary_nodes(layout, d, depth), d, leaf_size)


def _subtrees(rows: DataFrame, d: int, leaf_size: int) -> DataFrame:
    """(pos, leaf, pid, c*, w) of rows (node, level, lo, pid, c*, w), each node with its first position lo: its exact subtree in one task."""
    names = ["pos", "leaf", "pid", *_axes(d), "w"]
    read = [*_axes(d), "pid", "w"]

    def build(key, table):
        data = np.column_stack([table.column(c).to_numpy() for c in read]).astype(np.int64)
        out, leaves = [], []

        def split(node: int, part: np.ndarray, level: int) -> None:
            if len(part) <= leaf_size:
                out.append(part[np.argsort(part[:, d])])
                leaves.append(np.full(len(part), node))
                return
            part = part[np.lexsort((part[:, d], part[:, level % d]))]
            half = (len(part) + 1) // 2
            split(2 * node, part[:half], level + 1)
            split(2 * node + 1, part[half:], level + 1)

        split(key[0].as_py(), data, table.column("level")[0].as_py())
        rows, leaf = np.concatenate(out), np.concatenate(leaves)
        columns = [table.column("lo")[0].as_py() + np.arange(len(rows)), leaf, rows[:, d], *(rows[:, i] for i in range(d)), rows[:, d + 1]]
        return pa.table([pa.array(c.astype(np.int64)) for c in columns], names)

    return rows.groupBy("node").applyInArrow(build, ", ".join(f"{c} bigint" for c in names))


def _binary_nodes(layout: DataFrame, d: int, depth: int) -> DataFrame:
    up = F.filter(F.transform(F.sequence(F.lit(0), F.lit(depth)), lambda s: F.call_function("shiftright", F.col("leaf"), s)), lambda x: x > 0)
    rows = _leaves(layout, d).withColumn("node", F.explode(up))
    level = F.floor(F.log2(F.col("node") + F.lit(0.5))).cast("int")
    return _aggregate(rows.withColumns({"parent": F.shiftright("node", 1), "level": level}), d)


def morton(points: DataFrame, d: int = 2, leaf_size: int = LEAF, bits: int | None = None, curve: str = "z") -> Index:
    """Space-filling order; nodes are key prefixes under a marker bit, opened while they hold more than a leaf.

    A prefix that has as many bits as the cells is a leaf however many points it holds.
    """
    bits = bits or min(16, 60 // d)
    edge = points.agg(*(f(c) for c in _axes(d) for f in (F.min, F.max))).first()
    cells = [cell(F.col(c), edge[2 * i] or 0, edge[2 * i + 1] or 0, bits) for i, c in enumerate(_axes(d))]
    keyed = points.withColumns({f"_z{i}": c for i, c in enumerate(cells)})
    z = [F.col(f"_z{i}") for i in range(d)]
    keyed = keyed.withColumn("z", interleaved(z, bits) if curve == "z" else hilbert(z, bits)).drop(*(f"_z{i}" for i in range(d)))
    placed = written(positions(keyed, ["z", "pid"]), "morton-rows")
    per_key = placed.groupBy("z").agg(F.min("pos").alias("lo"), (F.max("pos") + 1).alias("hi"), F.sum("w").alias("wsum"), *_bounds(d))
    marked = F.col("z").bitwiseOR(F.lit(1 << (d * bits)))
    every = per_key.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(bits)))).withColumn("node", F.call_function("shiftright", marked, (F.lit(bits) - F.col("level")) * d))
    merged = [f(f"b_{m}{i}").alias(f"b_{m}{i}") for i in range(d) for m, f in (("lo", F.min), ("hi", F.max))]
    every = every.groupBy("node", "level").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("wsum").alias("wsum"), *merged)
    every = written(every.withColumn("parent", F.shiftright("node", d)), "morton-tree")
    size = every.select(F.col("node").alias("_n"), (F.col("hi") - F.col("lo")).alias("_size"))
    nodes = every.join(size, F.col("parent") == F.col("_n"), "left").where((F.col("level") == 0) | (F.col("_size") > leaf_size)).drop("_n", "_size")
    nodes = nodes.withColumn("is_leaf", (F.col("hi") - F.col("lo") <= leaf_size) | (F.col("level") == bits))
    leaves = nodes.where("is_leaf").select(F.col("node").alias("leaf"), "level")
    prefix = F.explode(F.transform(F.sequence(F.lit(0), F.lit(bits)), lambda v: F.call_function("shiftright", marked, (F.lit(bits) - v) * d)))
    of = placed.select("z").distinct().select("z", prefix.alias("leaf")).join(leaves, "leaf", "left_semi")
    return _finish("morton", placed.join(of, "z"), nodes, d, leaf_size)


def packed(points: DataFrame, d: int = 2, leaf_size: int = LEAF, fanout: int = FANOUT) -> Index:
    """Tile-packed tree: slabs by rank on one axis after another, then runs of fanout children."""
    n = points.count()
    rows = written(positions(points, ["c0", "pid"], "_r"), "packed-rows").withColumns({"slab": F.lit(0).cast("bigint")})
    leaves = max(1, -(-n // leaf_size))
    per_axis = max(1, int(np.ceil(leaves ** (1 / d))))
    for i in range(d):
        last = i == d - 1
        size = leaf_size if last else leaf_size * int(np.ceil(leaves / per_axis ** (i + 1)))
        if i:
            rows = rows.withColumn("_r", F.row_number().over(Window.partitionBy("slab").orderBy(f"c{i}", "pid")) - 1)
        rows = rows.withColumn("slab", F.col("slab") * (1 << 20) + F.floor(F.col("_r") / size))
    tiles = positions(rows.select("slab").distinct(), ["slab"], "tile")
    rows = rows.join(tiles, "slab").drop("slab", "_r")
    placed = written(positions(rows, ["tile", "pid"]), "packed-placed")
    top, count = 0, tiles.count()
    while count > 1:
        top, count = top + 1, -(-count // fanout)
    layout = placed.withColumn("leaf", F.col("tile"))
    rows = _leaves(layout, d).withColumn("_up", F.explode(F.sequence(F.lit(0), F.lit(top))))
    here = lambda up: up * F.lit(1 << 40) + F.floor(F.col("leaf") / F.pow(F.lit(float(fanout)), up)).cast("bigint")
    rows = rows.withColumns({"node": here(F.col("_up").cast("bigint")), "parent": F.when(F.col("_up") < top, here(F.col("_up").cast("bigint") + 1)).otherwise(F.lit(-1)), "level": (F.lit(top) - F.col("_up")).cast("int")})
    return _finish("packed", layout, _aggregate(rows, d), d, leaf_size)


def from_hierarchy(points: DataFrame, edges: DataFrame, leaf_of: DataFrame, d: int, depth: int) -> Index:
    """Any tree: edges (child, parent, ord) and leaf_of (pid, leaf); leaves follow each other depth first.

    Valid if every point is in exactly one leaf.  depth bounds the number of levels; a leaf's path holds
    the ord of every node from the root down.
    """
    root = edges.select(F.col("parent").alias("node")).join(edges.select(F.col("child").alias("node")), "node", "left_anti").distinct()
    paths = root.select("node", F.lit(-1).cast("bigint").alias("parent"), F.array().cast("array<bigint>").alias("path"), F.array("node").alias("line"))
    found, front = paths, paths
    for _ in range(depth):
        front = front.select(F.col("node").alias("parent"), "path", "line").join(edges, "parent").select(F.col("child").alias("node"), "parent", F.concat("path", F.array(F.col("ord").cast("bigint"))).alias("path"), F.concat("line", F.array("child")).alias("line"))
        found = found.unionByName(front)
    found = written(found, "hierarchy")
    placed = points.join(leaf_of, "pid").join(found.select(F.col("node").alias("leaf"), "path", "line"), "leaf")
    placed = written(positions(placed.withColumn("_path", F.array_join(F.transform("path", lambda x: F.lpad(x.cast("string"), 19, "0")), "/")), ["_path", "pid"]), "hierarchy-rows")
    rows = _leaves(placed, d, "line").select("*", F.posexplode("line").alias("level", "node")).withColumn("parent", F.when(F.col("level") > 0, F.element_at("line", F.col("level"))).otherwise(F.lit(-1)))
    return _finish("hierarchy", placed, _aggregate(rows, d), d, 0)


def median_sharded(points: DataFrame, d: int = 2, leaf_size: int = LEAF, shards: int = 8, sample: int = 100_000, seed: int = 7) -> Index:
    """Median tree for large sets: the top of the tree from a bounded sample, one shuffle, then exact subtrees.

    shards is a power of two.  Top boxes are only about balanced, which costs a constant and no correctness.
    """
    top = shards.bit_length() - 1
    n = points.count()
    drawn = points.where(F.xxhash64(F.lit(seed), F.col("pid")).bitwiseAND(F.lit((1 << 30) - 1)) < int(min(1.0, sample / max(n, 1)) * (1 << 30)))
    rows = np.array([tuple(r) for r in drawn.select(*_axes(d), "pid").collect()], np.int64).reshape(-1, d + 1)
    cuts: dict[int, tuple[int, int]] = {}

    def cut(node: int, part: np.ndarray, level: int) -> None:
        if level == top:
            return
        part = part[np.lexsort((part[:, -1], part[:, level % d]))]
        half = (len(part) + 1) // 2
        cuts[node] = (int(part[half - 1, level % d]), int(part[half - 1, -1])) if len(part) else (0, 0)
        cut(2 * node, part[:half], level + 1)
        cut(2 * node + 1, part[half:], level + 1)

    cut(1, rows, 0)
    shard = F.lit(1).cast("bigint")
    for level in range(top):
        at = F.create_map(*[x for node in range(1 << level, 2 << level) for x in (F.lit(node).cast("bigint"), F.struct(F.lit(cuts[node][0]).alias("c"), F.lit(cuts[node][1]).alias("p")))])
        here = at[F.col("shard")]
        c = F.col(f"c{level % d}")
        if level == 0:
            points = points.withColumn("shard", shard)
        points = points.withColumn("shard", F.col("shard") * 2 + F.when((c < here["c"]) | ((c == here["c"]) & (F.col("pid") <= here["p"])), 0).otherwise(1))
    if top == 0:
        points = points.withColumn("shard", shard)
    points = written(points, "shards")
    total, offsets = 0, []
    for s, size in sorted((r["shard"], r["n"]) for r in points.groupBy("shard").agg(F.count("*").alias("n")).collect()):
        offsets.append((s, total))
        total += size
    spark = points.sparkSession
    base = F.broadcast(spark.createDataFrame(offsets or [(1, 0)], "node bigint, lo bigint"))
    rows = points.withColumnRenamed("shard", "node").join(base, "node").withColumn("level", F.lit(top))
    layout = written(_subtrees(rows, d, leaf_size), "median-rows")
    depth = (layout.agg(F.max("leaf")).first()[0] or 1).bit_length() - 1
    return _finish("median", layout, _binary_nodes(layout, d, depth), d, leaf_size)
