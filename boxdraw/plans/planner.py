"""Choice of a method by the share of points in a box and the number of draws."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.cover import cover
from .layouts import Index


def choose(idx: Index, boxes: DataFrame, many: float = 0.5, wide: float = 0.3, few: int = 4) -> DataFrame:
    """(qid, k, expected, boundary, method).

    Descent for few draws from wide boxes; the plain range query when the draws near the number of points;
    scanning the boundary when it costs less than the draws that would be refused; else refusal.
    """
    c = cover(idx, boxes).groupBy("qid").agg(
        F.sum(F.when(F.col("interior"), F.col("hi") - F.col("lo")).otherwise(0)).alias("inner"), F.sum(F.when(~F.col("interior"), F.col("hi") - F.col("lo")).otherwise(0)).alias("boundary")
    )
    rows = boxes.select("qid", "k").join(c, "qid", "left").na.fill(0, ["inner", "boundary"])
    rows = rows.withColumn("expected", F.col("inner") + F.floor(F.col("boundary") / 2))
    refused = F.col("k") * (F.col("inner") + F.col("boundary")) / F.greatest(F.col("expected"), F.lit(1)) - F.col("k")
    method = (
        F.when(F.col("inner") + F.col("boundary") == 0, "empty").when((F.col("k") <= few) & (F.col("expected") >= wide * idx.n), "random_descent").when(F.col("k") >= many * F.col("expected"), "range_then_draw").when(refused > F.col("boundary"), "boundary_scan").otherwise("cover")
    )
    return rows.select("qid", "k", "expected", "boundary", method.alias("method"))
