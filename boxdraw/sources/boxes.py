"""Query boxes: qid, closed bounds lo0, hi0, .. and the number of draws k."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.rng import below

#: Boxes over line items: price in cents, then days.
LINE_BOXES = {
    1: ((3000000, 3150000), (1000, 1200)),
    2: ((2000000, 4000000), (500, 1500)),
    3: ((5000000, 5050000), (0, 2555)),
    4: ((0, 11000000), (700, 704)),
    5: ((20000000, 30000000), (0, 10)),
    6: ((0, 20000000), (0, 4000)),
}
EVENT_BOX = ((604800, 1209600), (2000, 6000))
ORDER_BOX = ((10000000, 20000000), (400, 900))
#: Centre and extent of the grid of shares and ratios.
CENTRE, EXTENT = (5000000, 1250), (10410000, 2500)
SHARES = (0.0001, 0.001, 0.01)
RATIOS = (1, 4, 16, 64)
#: Points that tell how far a generated box must reach, at most.
SAMPLE = 1 << 16


def boxes(spark: SparkSession, bounds: dict[int, tuple], k: int = 1000) -> DataFrame:
    d = len(next(iter(bounds.values())))
    schema = "qid bigint, " + ", ".join(f"lo{i} bigint, hi{i} bigint" for i in range(d)) + ", k bigint"
    return spark.createDataFrame([(q, *(x for pair in b for x in pair), k) for q, b in bounds.items()], schema)


def grid_bounds(shares=SHARES, ratios=RATIOS) -> dict[int, tuple]:
    """Boxes of a share of the extent and a ratio of sides, about one centre; qid = 100 * share number + ratio."""
    out = {}
    for n, share in enumerate(shares):
        for ratio in ratios:
            side = (share * ratio) ** 0.5, (share / ratio) ** 0.5
            out[100 * (n + 1) + ratio] = tuple((int(-(-(c - s * e / 2) // 1)), int((c + s * e / 2) // 1)) for c, s, e in zip(CENTRE, side, EXTENT))
    return out


def generated(points: DataFrame, n: int, share: float, ratio: float = 1.0, sd: float = 0.1, k: int = 1000, seed: int = 7, d: int = 2, by: str = "points") -> DataFrame:
    """n boxes about random points that hold share of the points, or of the extent, times 1 + a normal deviate of sd.

    ratio is that of the first two sides, as shares of the extent of all points.  Anchors are the n points with the
    smallest keyed numbers, so they are a uniform choice without order.  By points, a box grows about its anchor
    until it holds its share of the ``SAMPLE`` points with the smallest keyed numbers (of all points if they are
    no more); points on its edge are inside, so ties may add some.
    """
    axes = [f"c{i}" for i in range(d)]
    edge = points.agg(*(f(c).alias(f"{m}{i}") for i, c in enumerate(axes) for m, f in (("a", F.min), ("b", F.max)))).first()
    if edge["a0"] is None:
        return boxes(points.sparkSession, {0: ((0, 0),) * d}, k).limit(0)
    numbered = points.select("pid", *axes, below(F.lit(1 << 40), seed, "pid", purpose="anchor", mode="fast").alias("_r"))
    anchors = numbered.orderBy("_r", "pid").limit(n)
    anchors = anchors.withColumn("qid", F.row_number().over(Window.orderBy("_r", "pid")).cast("bigint"))
    u = [(below(F.lit(1 << 30), seed, "qid", purpose=f"size{i}", mode="fast") + 1) / float((1 << 30) + 1) for i in (0, 1)]
    normal = F.sqrt(-2 * F.log(u[0])) * F.cos(F.lit(6.283185307179586) * u[1])
    size = F.greatest(F.lit(share) * (1 + sd * normal), F.lit(share / 10))
    sides = [float(edge[f"b{i}"] - edge[f"a{i}"] + 1) * (ratio ** (0.5 if i == 0 else -0.5) if d >= 2 and i < 2 else 1.0) for i in range(d)]
    if by == "points":
        some = numbered.orderBy("_r", "pid").limit(SAMPLE).select(*axes).toPandas().to_numpy(float)
        held = points.sparkSession.sparkContext.broadcast(some / sides)
        anchors = anchors.withColumn("_want", F.least(F.greatest(F.lit(1), F.ceil(size * len(some))), F.lit(len(some))))

        def grow(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for f in frames:
                away = [np.partition(np.abs(held.value - own).max(axis=1), w - 1)[w - 1] for own, w in zip(f[axes].to_numpy(float) / sides, f["_want"])]
                yield f[["qid", *axes]].assign(_away=np.array(away, float))

        anchors = anchors.select("qid", *axes, "_want").mapInPandas(grow, "qid bigint, " + ", ".join(f"{c} bigint" for c in axes) + ", _away double")
        half = [F.col("_away") * side + 1e-3 for side in sides]
    else:
        half = [F.pow(size, 1 / d) * side / 2 for side in sides]
    cols = [x for c, h, i in zip(axes, half, range(d)) for x in (F.ceil(F.col(c) - h).cast("bigint").alias(f"lo{i}"), F.floor(F.col(c) + h).cast("bigint").alias(f"hi{i}"))]
    return anchors.select("qid", *cols, F.lit(k).cast("bigint").alias("k"))
