"""Draws over a layout cut into shards: by the shards that a box meets, or from all by their mass."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import alias
from ..functions.geometry import meets
from ..functions.rng import below
from ..plans.layouts import Index
from ..plans.storage import written
from .cover import cover
from .draw import expected_rate, items_of, scanned, until_filled


def shard_of(idx: Index, shards: int):
    """Shard of a position: equal runs of positions."""
    return F.call_function("div", F.col("pos") * shards, F.lit(max(idx.n, 1)).cast("bigint"))


def shard_boxes(idx: Index, shards: int) -> DataFrame:
    """(shard, n, wsum, b_lo*, b_hi*) of each shard; one row for a shard, broadcast by the router."""
    rows = idx.layout.withColumn("shard", shard_of(idx, shards))
    return rows.groupBy("shard").agg(F.count("*").alias("n"), F.sum("w").alias("wsum"), *[f(f"c{i}").alias(f"b_{m}{i}") for i in range(idx.d) for m, f in (("lo", F.min), ("hi", F.max))])


def shard_route(idx: Index, boxes: DataFrame, shards: int) -> DataFrame:
    """(qid, shard): the shards whose boxes meet a query box."""
    return boxes.join(F.broadcast(shard_boxes(idx, shards)), meets(idx.d)).select("qid", "shard")


def shard_masses(idx: Index, boxes: DataFrame, shards: int) -> DataFrame:
    """(qid, shard, mass): points of the box's cover in each shard; runs are cut where shards end."""
    pieces = shard_pieces(idx, cover(idx, boxes), shards)
    return pieces.groupBy("qid", "shard").agg(F.sum(F.col("hi") - F.col("lo")).alias("mass"))


def shard_pieces(idx: Index, covered: DataFrame, shards: int) -> DataFrame:
    """Cover runs cut at the ends of shards, with their shard."""
    n = F.lit(max(idx.n, 1)).cast("bigint")
    first = F.call_function("div", F.col("lo") * shards, n)
    last = F.call_function("div", (F.col("hi") - 1) * shards, n)
    rows = covered.withColumn("shard", F.explode(F.sequence(first, last)))
    begin = F.call_function("div", F.col("shard") * n + (shards - 1), F.lit(shards).cast("bigint"))
    end = F.call_function("div", (F.col("shard") + 1) * n + (shards - 1), F.lit(shards).cast("bigint"))
    return rows.withColumns({"lo": F.greatest("lo", begin), "hi": F.least("hi", end)})


def shard_scatter(idx: Index, boxes: DataFrame, shards: int, seed: int = 1, mode: str = "portable") -> DataFrame:
    """Draws through one more alias level: shard by mass, then run inside the shard, then place."""
    covered = written(cover(idx, boxes), "cover")
    pieces = written(shard_pieces(idx, covered, shards), "pieces")
    masses = pieces.groupBy("qid", "shard").agg(F.sum(F.col("hi") - F.col("lo")).alias("mass"))
    top = alias.build_sql(masses, "qid", "shard", "mass")
    grp = F.col("qid") * F.lit(1 << 20) + F.col("shard")
    items = written(items_of(pieces.withColumn("q", F.col("qid")).withColumn("qid", grp), "n"), "items")
    inner = alias.build_sql(items, "qid", "item", "mass").withColumnRenamed("qid", "grp")
    held = items.withColumnRenamed("qid", "grp").select("grp", "item", "to", "interior")

    def propose(js: DataFrame) -> DataFrame:
        rows = alias.draw(js, top, "qid", seed, ["qid", "j"], "shard", mode).withColumnRenamed("item", "shard").withColumn("grp", grp)
        rows = alias.draw(rows, inner, "grp", seed, ["qid", "j"], "run", mode).join(held, ["grp", "item"])
        return rows.withColumn("pos", F.col("item") + below(F.col("to") - F.col("item"), seed, "qid", "j", purpose="place", mode=mode)).withColumn("test", F.col("interior"))

    return until_filled(idx, boxes, expected_rate(idx, boxes, covered), propose, lambda left: scanned(idx, left, None, seed, mode))
