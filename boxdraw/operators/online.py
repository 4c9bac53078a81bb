"""Estimates from draws: running means with intervals, sums and counts, importance weights, groups."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

Z = 1.959963984540054


def running(draws: DataFrame, value: str, steps: list[int] | None = None, z: float = Z) -> DataFrame:
    """(qid, n, mean, low, high): the estimate after each draw (or after the given numbers of draws)."""
    seen = Window.partitionBy("qid").orderBy("draw").rowsBetween(Window.unboundedPreceding, 0)
    rows = draws.select("qid", "draw", F.col(value).cast("double").alias("v"))
    rows = rows.withColumns({"n": F.count("*").over(seen), "mean": F.avg("v").over(seen), "_s": F.coalesce(F.stddev_samp("v").over(seen), F.lit(0.0))})
    half = z * F.col("_s") / F.sqrt("n")
    rows = rows.withColumns({"low": F.col("mean") - half, "high": F.col("mean") + half}).select("qid", "n", "mean", "low", "high")
    return rows.where(F.col("n").isin(*steps)) if steps else rows


def until_width(estimates: DataFrame, width: float, least: int = 30) -> DataFrame:
    """The first estimate of each query whose interval is no wider than width."""
    ok = estimates.where((F.col("n") >= least) & (F.col("high") - F.col("low") <= width))
    return ok.withColumn("_r", F.row_number().over(Window.partitionBy("qid").orderBy("n"))).where("_r = 1").drop("_r")


def totals(draws: DataFrame, value: str, counts: DataFrame) -> DataFrame:
    """(qid, sum_estimate, count): mean of the draws times the number of points (qid, box_points)."""
    mean = draws.groupBy("qid").agg(F.avg(F.col(value).cast("double")).alias("m"))
    return mean.join(counts, "qid").select("qid", (F.col("m") * F.col("box_points")).alias("sum_estimate"), F.col("box_points").alias("count"))


def importance(draws: DataFrame, value: str, weights: DataFrame) -> DataFrame:
    """(qid, sum_estimate): mean of value over its chance w / W, for weighted draws; weights is (qid, box_weight)."""
    rows = draws.join(weights, "qid")
    return rows.groupBy("qid").agg(F.avg(F.col(value).cast("double") * F.col("box_weight") / F.col("w")).alias("sum_estimate"))


def groups(draws: DataFrame, by: list, value: str) -> DataFrame:
    """Share and mean of each group of draws, with the grand total (rollup)."""
    n = F.count("*").alias("n")
    return draws.rollup("qid", *by).agg(n, F.avg(F.col(value).cast("double")).alias("mean"))
