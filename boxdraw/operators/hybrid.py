"""Draws from several methods one after the other, as each becomes ready."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.layouts import Index
from .baselines import random_descent
from .cover import cover
from .draw import uniform, weighted


def timeline(idx: Index, boxes: DataFrame, ticks: list[int], mass: str = "n") -> DataFrame:
    """(qid, tick, descent, cover, scan, hybrid): draws delivered after so many unit costs.

    A unit is one random number or one node or point touched.  Descent costs depth * n / c(R) a draw from
    the start; the cover starts after its nodes are visited and costs two numbers over its accepted
    share; the scan starts after its boundary points are read too and costs two.  The hybrid uses the
    best that is ready.
    """
    covered = cover(idx, boxes)
    m = F.col("wsum") if mass == "w" else F.col("hi") - F.col("lo")
    c = covered.groupBy("qid").agg(F.count("*").alias("m"), F.sum(m).alias("mass"), F.sum(F.when(~F.col("interior"), F.col("hi") - F.col("lo")).otherwise(0)).alias("edge"))
    from .draw import expected_refusal

    held = expected_refusal(idx, boxes, mass)
    whole = idx.nodes.where("level = 0").select((F.col("wsum") if mass == "w" else F.col("cnt")).alias("whole"))
    rows = c.join(held, "qid").join(F.broadcast(whole)).where("box_mass > 0")
    div = lambda a, b: F.call_function("div", a, b)
    slow = F.lit(max(idx.depth, 1)) * F.col("whole")
    ready1, ready2 = 2 * F.col("m") + idx.depth, 2 * F.col("m") + idx.depth + F.col("edge")
    rows = rows.withColumn("tick", F.explode(F.array(*[F.lit(t).cast("bigint") for t in ticks])))
    t = F.col("tick")
    descent = lambda u: div(u * F.col("box_mass"), slow)
    covering = lambda u: div(u * F.col("box_mass"), 2 * F.col("cover_mass"))
    zero = F.lit(0).cast("bigint")
    since1, since2 = F.greatest(t - ready1, zero), F.greatest(t - ready2, zero)
    hybrid = descent(F.least(t, ready1)) + covering(F.least(since1, F.col("edge"))) + div(since2, F.lit(2).cast("bigint"))
    return rows.select("qid", "tick", descent(t).alias("descent"), covering(since1).alias("cover"), div(since2, F.lit(2).cast("bigint")).alias("scan"), hybrid.alias("hybrid"))


def hybrid_draw(idx: Index, boxes: DataFrame, seed: int = 1, mode: str = "portable", mass: str = "n", shares: tuple[float, float] = (0.05, 0.35)) -> DataFrame:
    """Draws with a stage column: the first share by descent, then by the cover, the rest by boundary scan.

    The three run as jobs of their own, at the same time, each with numbers of its own.
    """
    a = F.ceil(F.col("k") * shares[0])
    b = F.ceil(F.col("k") * shares[1])
    parts = {
        1: lambda q: random_descent(idx, q, seed * 3 + 1, mode, mass, "lca"),
        2: lambda q: (weighted if mass == "w" else uniform)(idx, q, seed * 3 + 2, mode),
        3: lambda q: (weighted if mass == "w" else uniform)(idx, q, seed * 3 + 3, mode, boundary_scan=True),
    }
    sizes = {1: a, 2: F.greatest(b - a, F.lit(0)), 3: F.greatest(F.col("k") - F.greatest(a, b), F.lit(0))}
    with ThreadPoolExecutor(3) as pool:
        jobs = {s: pool.submit(parts[s], boxes.withColumn("k", sizes[s].cast("bigint")).where("k > 0")) for s in parts}
        found = [jobs[s].result().withColumn("stage", F.lit(s)) for s in parts]
    rows = found[0].unionByName(found[1]).unionByName(found[2])
    return rows.withColumn("draw", F.row_number().over(Window.partitionBy("qid").orderBy("stage", "draw")).cast("bigint") - 1)
