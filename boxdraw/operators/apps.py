"""What draws are used for: maps, densities, autocorrelation, scans, variograms, batches, sites."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .cover import in_box


def thin(draws: DataFrame, x0: int, y0: int, tile_x: int, tile_y: int, q: int) -> DataFrame:
    """At most q draws in each tile, the first ones."""
    tile = [F.call_function("div", F.col("c0") - x0, F.lit(tile_x).cast("bigint")).alias("tx"), F.call_function("div", F.col("c1") - y0, F.lit(tile_y).cast("bigint")).alias("ty")]
    rows = draws.select("*", *tile)
    return rows.withColumn("_r", F.row_number().over(Window.partitionBy("qid", "tx", "ty").orderBy("draw"))).where(F.col("_r") <= q).drop("_r")


def kde(draws: DataFrame, grid: DataFrame, h0: float, h1: float) -> DataFrame:
    """(qid, g, density): mean Gaussian kernel at grid points (g, x, y); grids are small and broadcast."""
    rows = draws.join(F.broadcast(grid))
    u, v = (F.col("c0") - F.col("x")) / h0, (F.col("c1") - F.col("y")) / h1
    return rows.groupBy("qid", "g").agg(F.avg(F.exp(-(u * u + v * v) / 2)).alias("density"))


def _pairs(draws: DataFrame, value: str, band: int) -> DataFrame:
    """Pairs of draws of one query no farther apart than band on either axis, met through cells of that size."""
    cell = [F.call_function("div", F.col(c), F.lit(band).cast("bigint")) for c in ("c0", "c1")]
    a = draws.select("qid", F.col("draw").alias("i"), F.col("c0").alias("x"), F.col("c1").alias("y"), F.col(value).cast("double").alias("v"), cell[0].alias("cx"), cell[1].alias("cy"))
    near = F.explode(F.array(*[F.struct((F.col("cx") + dx).alias("cx"), (F.col("cy") + dy).alias("cy")) for dx in (-1, 0, 1) for dy in (-1, 0, 1)]))
    b = a.select("qid", F.col("i").alias("j"), F.col("x").alias("x2"), F.col("y").alias("y2"), F.col("v").alias("v2"), near.alias("n")).select("qid", "j", "x2", "y2", "v2", "n.cx", "n.cy")
    return a.join(b, ["qid", "cx", "cy"]).where((F.col("i") != F.col("j")) & (F.abs(F.col("x") - F.col("x2")) <= band) & (F.abs(F.col("y") - F.col("y2")) <= band))


def moran(draws: DataFrame, value: str, band: int) -> DataFrame:
    """(qid, pairs, i): Moran's I with weight 1 for draws within band of each other."""
    mean = draws.groupBy("qid").agg(F.avg(F.col(value).cast("double")).alias("m"), F.var_pop(F.col(value).cast("double")).alias("s2"))
    p = _pairs(draws, value, band).join(mean, "qid")
    return p.groupBy("qid").agg(F.count("*").alias("pairs"), (F.avg((F.col("v") - F.col("m")) * (F.col("v2") - F.col("m"))) / F.first("s2")).alias("i"))


def variogram(draws: DataFrame, value: str, band: int, bins: int) -> DataFrame:
    """(qid, bin, pairs, gamma): half the mean squared difference by distance, up to band."""
    p = _pairs(draws, value, band)
    far = F.greatest(F.abs(F.col("x") - F.col("x2")), F.abs(F.col("y") - F.col("y2")))
    bin_ = F.least(F.call_function("div", far * bins, F.lit(band + 1).cast("bigint")), F.lit(bins - 1))
    return p.groupBy("qid", bin_.alias("bin")).agg(F.count("*").alias("pairs"), (F.avg((F.col("v") - F.col("v2")) * (F.col("v") - F.col("v2"))) / 2).alias("gamma"))


def kriging(draws: DataFrame, value: str, at: DataFrame, sill: float, length: float, most: int = 64) -> DataFrame:
    """(qid, g, estimate): ordinary kriging from a query's first ``most`` draws with an exponential covariance."""
    import numpy as np
    import pandas as pd

    def solve(f: pd.DataFrame) -> pd.DataFrame:
        s = f[["draw", "c0", "c1", "v"]].drop_duplicates("draw").drop_duplicates(["c0", "c1"])
        xy, v = s[["c0", "c1"]].to_numpy(float), s["v"].to_numpy(float)
        cov = lambda a, b: sill * np.exp(-np.hypot(*(a[:, None] - b[None]).transpose(2, 0, 1)) / length)
        k = np.ones((len(s) + 1, len(s) + 1))
        k[:-1, :-1], k[-1, -1] = cov(xy, xy) + 1e-9 * sill * np.eye(len(s)), 0
        g = f[["g", "x", "y"]].drop_duplicates("g")
        right = np.vstack((cov(xy, g[["x", "y"]].to_numpy(float)), np.ones(len(g))))
        weight = np.linalg.lstsq(k, right, rcond=None)[0][:-1]
        return pd.DataFrame({"qid": f["qid"].iloc[0], "g": g["g"].to_numpy(), "estimate": v @ weight})

    rows = draws.where(F.col("draw") < most).select("qid", "draw", "c0", "c1", F.col(value).cast("double").alias("v")).join(F.broadcast(at))
    return rows.groupBy("qid").applyInPandas(solve, "qid bigint, g bigint, estimate double")


def scan(points: DataFrame, boxes: DataFrame, d: int = 2) -> DataFrame:
    """(qid, n, hits, llr): Kulldorff's likelihood ratio of each box; weight is the count of cases, points the base."""
    total = points.agg(F.count("*").alias("all_n"), F.sum("w").cast("bigint").alias("all_w"))
    held = in_box(points, boxes, d).groupBy("qid").agg(F.count("*").alias("n"), F.sum("w").cast("bigint").alias("hits"))
    rows = held.join(F.broadcast(total))
    expect = F.col("all_w") * F.col("n") / F.col("all_n")

    def term(a: Column, b: Column) -> Column:
        return F.when(a > 0, a * F.log(a / b)).otherwise(0.0)

    llr = term(F.col("hits").cast("double"), expect) + term((F.col("all_w") - F.col("hits")).cast("double"), F.col("all_w") - expect)
    return rows.select("qid", "n", "hits", F.when((F.col("hits") > expect) & (F.col("n") < F.col("all_n")), llr).otherwise(0.0).alias("llr"))


def minibatches(draws: DataFrame, size: int, folds: int | None = None) -> DataFrame:
    """Adds batch (runs of size draws) and, with folds, the fold of each draw."""
    rows = draws.withColumn("batch", F.call_function("div", F.col("draw"), F.lit(size).cast("bigint")))
    return rows.withColumn("fold", F.pmod("draw", F.lit(folds))) if folds else rows


def recommend(draws: DataFrame, k: int) -> DataFrame:
    """(qid, rank, pid, hits): the points that weighted draws hit most."""
    hits = draws.groupBy("qid", "pid").agg(F.count("*").alias("hits"))
    order = Window.partitionBy("qid").orderBy(F.desc("hits"), "pid")
    return hits.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("qid", "rank", "pid", "hits")
