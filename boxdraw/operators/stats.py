"""Checks of draws against their law, and counts of what a method spends."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.layouts import Index
from .cover import cover, in_box


def law(points: DataFrame, boxes: DataFrame, d: int, mass: str = "n") -> DataFrame:
    """(qid, pid, p): the exact chance of each point of a box."""
    held = in_box(points, boxes, d)
    m = F.col("w") if mass == "w" else F.lit(1)
    total = F.broadcast(held.groupBy("qid").agg(F.sum(m).alias("_total")))  # a row for each box
    return held.join(total, "qid").select("qid", "pid", (m / F.col("_total")).alias("p")).where("p > 0")


def chi_square(draws: DataFrame, expected: DataFrame, buckets: int = 32) -> DataFrame:
    """(qid, n, df, chi2): counts by bucket of pid against the law."""
    b = F.pmod(F.col("pid"), F.lit(buckets)).alias("b")
    got = draws.groupBy("qid", b).agg(F.count("*").alias("o"))
    n = draws.groupBy("qid").agg(F.count("*").alias("n"))
    want = expected.groupBy("qid", b).agg(F.sum("p").alias("p"))
    rows = want.join(got, ["qid", "b"], "left").join(n, "qid")
    e = F.col("p") * F.col("n")
    gap = F.coalesce(F.col("o"), F.lit(0)) - e
    return rows.groupBy("qid").agg(F.first("n").alias("n"), (F.count("*") - 1).alias("df"), F.sum(gap * gap / e).alias("chi2"))


def chi_p(table: DataFrame) -> DataFrame:
    """Adds z, the normal score of chi2 (Wilson-Hilferty), for a test without tables."""
    k = F.greatest(F.col("df"), F.lit(1)).cast("double")
    return table.withColumn("z", (F.pow(F.col("chi2") / k, F.lit(1 / 3)) - (1 - 2 / (9 * k))) / F.sqrt(2 / (9 * k)))


def overlap(a: DataFrame, b: DataFrame, box_points: DataFrame) -> DataFrame:
    """(qid, same, expected): pairs of equal points in two sets of draws of one box, and k*k/n."""
    x = a.groupBy("qid", "pid").agg(F.count("*").alias("x"))
    y = b.groupBy("qid", "pid").agg(F.count("*").alias("y"))
    same = x.join(y, ["qid", "pid"]).groupBy("qid").agg(F.sum(F.col("x") * F.col("y")).alias("same"))
    n = a.groupBy("qid").agg(F.count("*").alias("ka")).join(b.groupBy("qid").agg(F.count("*").alias("kb")), "qid").join(box_points, "qid")
    return n.join(same, "qid", "left").select("qid", F.coalesce("same", F.lit(0)).alias("same"), (F.col("ka") * F.col("kb") / F.col("box_points")).alias("expected"))


def serial(draws: DataFrame, value: str) -> DataFrame:
    """(qid, n, r1): correlation of each draw with the next."""
    nxt = F.lead(F.col(value).cast("double")).over(Window.partitionBy("qid").orderBy("draw"))
    rows = draws.select("qid", F.col(value).cast("double").alias("v"), nxt.alias("v2")).where("v2 is not null")
    return rows.groupBy("qid").agg(F.count("*").alias("n"), F.corr("v", "v2").alias("r1"))


def spent(idx: Index, draws: DataFrame, boxes: DataFrame, numbers_per_try: int) -> DataFrame:
    """(qid, k, tries, rng_ok, rng_waste, refused): random numbers used for kept and for refused candidates."""
    t = draws.groupBy("qid").agg(F.count("*").alias("k"), F.sum("tries").alias("tries"))
    return t.select("qid", "k", "tries", (F.col("k") * numbers_per_try).alias("rng_ok"), ((F.col("tries") - F.col("k")) * numbers_per_try).alias("rng_waste"), ((F.col("tries") - F.col("k")) / F.col("tries")).alias("refused"))


def alias_cost(idx: Index, boxes: DataFrame) -> DataFrame:
    """(qid, m, interior, boundary, scanned): items of the top alias table without and with a boundary scan."""
    c = cover(idx, boxes)
    i = F.col("interior").cast("bigint")
    return c.groupBy("qid").agg(F.count("*").alias("m"), F.sum(i).alias("interior"), F.sum(1 - i).alias("boundary"), F.sum((1 - i) * (F.col("hi") - F.col("lo"))).alias("scanned"))


def level_counts(idx: Index) -> DataFrame:
    """(level, nodes, leaves, points) of the tree."""
    return idx.nodes.groupBy("level").agg(F.count("*").alias("nodes"), F.sum(F.col("is_leaf").cast("bigint")).alias("leaves"), F.sum("cnt").alias("points"))


def logical_bytes(idx: Index, weighted: bool = False, dual: bool = False, buffer: int = 0) -> dict[str, int]:
    """Bytes of raw points, nodes, leaf aliases, the dyadic tree and buffers at 8 bytes a number."""
    nodes = idx.nodes.count()
    raw = 8 * idx.n * (idx.d + (1 if weighted else 0))
    out = {"raw": raw, "nodes": 8 * nodes * (2 * idx.d + 3), "leaf_alias": 16 * idx.n if weighted and not dual else 0, "dyadic": 16 * 2 * idx.n if dual else 0, "buffers": 8 * buffer * nodes}
    return out | {"total": sum(out.values())}


def timed(make: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds and rows of a query run to its end."""
    start = time.perf_counter()
    n = make().count()
    return time.perf_counter() - start, n
