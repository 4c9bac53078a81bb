"""Draws where reading blocks is what costs: all places first, each block once; or one pass with reservoirs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import alias
from ..functions.geometry import Box
from ..functions.rng import below, u52
from ..plans.layouts import Index
from ..plans.storage import written
from .cover import cover, in_box
from .draw import _columns, items_of, points_of


def planned_places(idx: Index, boxes: DataFrame, seed: int = 1, mode: str = "portable", factor: int = 3) -> DataFrame:
    """(qid, j, pos, interior): candidate places of all boxes, chosen before anything is read."""
    covered = written(cover(idx, boxes), "cover")
    items = items_of(covered, "n")
    js = boxes.select("qid", "k").withColumn("j", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("k") * factor + 31)))
    rows = alias.draw(js, alias.build_sql(items, "qid", "item", "mass"), "qid", seed, ["qid", "j"], "run", mode).join(items, ["qid", "item"])
    return rows.withColumn("pos", F.col("item") + below(F.col("to") - F.col("item"), seed, "qid", "j", purpose="place", mode=mode)).select("qid", "j", "pos", "interior")


def touched_blocks(places: DataFrame, block: int) -> DataFrame:
    """(block, places): how many candidate places each block of positions serves."""
    return places.groupBy(F.call_function("div", F.col("pos"), F.lit(block).cast("bigint")).alias("block")).agg(F.count("*").alias("places"))


def batched_draw(idx: Index, boxes: DataFrame, seed: int = 1, mode: str = "portable", block: int = 4096, factor: int = 3) -> DataFrame:
    """Draws of many boxes with every block read at most once.

    Boxes whose candidates did not suffice are finished by the general loop of draws.
    """
    from .draw import uniform

    places = written(planned_places(idx, boxes, seed, mode, factor), "places")
    blocks = touched_blocks(places, block).select("block")
    part = idx.layout.withColumn("block", F.call_function("div", F.col("pos"), F.lit(block).cast("bigint"))).join(F.broadcast(blocks), "block", "left_semi").drop("block", "leaf")
    own = boxes.select("qid", "k", *(f"{m}{i}" for i in range(idx.d) for m in ("lo", "hi")))
    rows = places.join(part, "pos").join(F.broadcast(own), "qid").where(F.col("interior") | Box(idx.d).holds())
    rank = Window.partitionBy("qid").orderBy("j")
    rows = rows.withColumn("draw", F.row_number().over(rank).cast("bigint") - 1).where("draw < k").withColumn("tries", F.col("j") - F.coalesce(F.lag("j").over(rank), F.lit(-1)))
    rows = written(rows.select(*_columns(idx)), "batched")
    short = boxes.join(rows.groupBy("qid").agg(F.count("*").alias("_n")), "qid", "left").where("coalesce(_n, 0) < k").drop("_n")
    if short.isEmpty():
        return rows
    return rows.join(short.select("qid"), "qid", "left_anti").select(*_columns(idx)).unionByName(uniform(idx, short, seed, mode))


def block_reservoir(idx: Index, boxes: DataFrame, seed: int = 1, mass: str = "n", replacement: bool = True) -> DataFrame:
    """Draws by one pass over the points of the box.

    With replacement each of the k draws is a one-slot reservoir of its own: its point is the one with the
    smallest exponential of its weight, keyed by query, draw and point, so partial results merge by minimum.
    Without, the k smallest of one number a point are kept.
    """
    d = idx.d
    held = in_box(idx.layout.select("pos", "pid", *(f"c{i}" for i in range(d)), "w"), boxes, d)
    held = held.where("w > 0") if mass == "w" else held
    weight = F.col("w").cast("double") if mass == "w" else F.lit(1.0)
    if not replacement:
        key = -F.log((u52(seed, "qid", "pid", purpose="reservoir") + 1) / float(1 << 52)) / weight
        most = boxes.agg(F.max("k")).first()[0] or 0  # a plain number, so that each task keeps no more rows of a box
        rows = held.withColumn("draw", F.row_number().over(Window.partitionBy("qid").orderBy(key, "pid"))).where(F.col("draw") <= most)
        rows = rows.withColumn("draw", F.col("draw").cast("bigint") - 1).where("draw < k")
        return rows.withColumn("tries", F.lit(1).cast("bigint")).select(*_columns(idx))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        best: dict[int, tuple] = {}
        for f in frames:
            for q, g in f.groupby("qid"):
                k = int(g["k"].iloc[0])
                with np.errstate(over="ignore"):
                    x = g["pid"].to_numpy(np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15) + np.arange(k, dtype=np.uint64) * np.uint64(0xBF58476D1CE4E5B9) + np.uint64(int(q) & (2**63 - 1)) * np.uint64(0x94D049BB133111EB) + np.uint64(seed)
                    for shift, by in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
                        x = (x ^ (x >> np.uint64(shift))) * np.uint64(by)
                    x ^= x >> np.uint64(31)
                e = -np.log(((x >> np.uint64(12)).astype(float) + 1) / 2.0**52) / g["m"].to_numpy()[:, None]
                at = e.argmin(axis=0)
                new = (e[at, np.arange(k)], g["pos"].to_numpy()[at])
                if q in best:
                    better = new[0] < best[q][0]
                    new = (np.where(better, new[0], best[q][0]), np.where(better, new[1], best[q][1]))
                best[q] = new
        for q, (e, pos) in best.items():
            yield pd.DataFrame({"qid": q, "draw": np.arange(len(e)), "e": e, "pos": pos})

    parts = held.select("qid", "k", "pid", "pos", weight.alias("m")).mapInPandas(run, "qid bigint, draw bigint, e double, pos bigint")
    chosen = parts.groupBy("qid", "draw").agg(F.min_by("pos", F.struct("e", "pos")).alias("pos"))
    return points_of(idx, chosen).withColumn("tries", F.lit(1).cast("bigint")).select(*_columns(idx))
