"""Alias tables: constant-time draws in proportion to integer weights.

A table over m items of total weight W has m slots of capacity W; slot i keeps ``own`` units of item i
and gives the rest to ``alias``.  All of it is exact integer arithmetic on weights scaled by m.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .rng import below


def build_seq(weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(own, alias) by pairing under-full slots with over-full ones, one after another."""
    w = np.asarray(weights, np.int64)
    m, total = len(w), int(w.sum())
    own, alias = w * m, np.arange(m)
    small, large = [i for i in range(m) if own[i] < total], [i for i in range(m) if own[i] > total]
    while small and large:
        i, j = small.pop(), large[-1]
        alias[i] = j
        own[j] -= total - own[i]
        if own[j] <= total:
            large.pop()
            if own[j] < total:
                small.append(j)
    return own, alias


def build_sql(items: DataFrame, group: str, item: str, weight: str) -> DataFrame:
    """(group, slot, slots, total, own, item, alias) for every group at once, by prefix sums.

    Light slots queue up by what they lack, heavy ones by what they have over.  A light slot takes all it
    lacks from the first heavy one whose running surplus exceeds what lights before it lack.  A heavy
    slot whose running surplus ends strictly inside a light slot's share has lent too much and takes the
    difference from the heavy slot after it.  Items of weight 0 stay, as slots with nothing of their own.
    """
    by_item = Window.partitionBy(group).orderBy(item)
    whole = Window.partitionBy(group)
    rows = items.select(group, F.col(item).alias("item"), F.col(weight).cast("bigint").alias("_w"))
    by_item = Window.partitionBy(group).orderBy("item")
    rows = rows.withColumns({"slot": (F.row_number().over(by_item) - 1).cast("bigint"), "slots": F.count("*").over(whole), "total": F.sum("_w").over(whole)}).where("total > 0")
    rows = rows.withColumn("_scaled", F.col("_w") * F.col("slots"))
    rows = rows.withColumns({"_light": F.col("_scaled") <= F.col("total"), "_gap": F.abs(F.col("total") - F.col("_scaled"))})
    queue = Window.partitionBy(group, "_light").orderBy("slot").rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.withColumn("_end", F.sum("_gap").over(queue))
    rows = rows.withColumn("_x", F.when(F.col("_light"), F.col("_end") - F.col("_gap")).otherwise(F.col("_end")))
    down = Window.partitionBy(group).orderBy(F.desc("_x"), F.desc("_light"), F.desc("slot")).rowsBetween(Window.unboundedPreceding, -1)
    up = Window.partitionBy(group).orderBy("_x", "_light", "slot").rowsBetween(Window.unboundedPreceding, -1)
    heavy = F.when(~F.col("_light"), F.col("item"))
    rows = rows.withColumns({"_next": F.last(heavy, ignorenulls=True).over(down), "_over": F.last(F.when(F.col("_light"), F.col("_end")), ignorenulls=True).over(up)})
    lent = ~F.col("_light") & (F.col("_over") > F.col("_end"))
    own = F.when(F.col("_light"), F.col("_scaled")).when(lent, F.col("total") - (F.col("_over") - F.col("_end"))).otherwise(F.col("total"))
    alias = F.when((F.col("_light") & (F.col("_gap") > 0)) | lent, F.col("_next")).otherwise(F.col("item"))
    return rows.select(group, "slot", "slots", "total", own.alias("own"), "item", alias.alias("alias"))


def masses(table: DataFrame, group: str) -> DataFrame:
    """(group, item, mass): what each item holds over all slots, which is its weight times the slots."""
    own = table.select(group, "item", F.col("own").alias("mass"))
    lent = table.select(group, F.col("alias").alias("item"), (F.col("total") - F.col("own")).alias("mass"))
    return own.union(lent).groupBy(group, "item").agg(F.sum("mass").alias("mass"))


def draw(draws: DataFrame, table: DataFrame, group: str, seed: int, key: list[Column | str], purpose: str, mode: str, slots: DataFrame | None = None) -> DataFrame:
    """Adds ``item`` to draws, which hold the group; two keyed numbers choose slot and side."""
    sizes = slots if slots is not None else table.groupBy(group).agg(F.first("slots").alias("_slots"))
    rows = draws.join(sizes, group)
    rows = rows.withColumn("_slot", below(F.col("_slots"), seed, *key, purpose=purpose + "s", mode=mode))
    held = table.select(group, F.col("slot").alias("_slot"), "own", F.col("total").alias("_total"), F.col("item").alias("_item"), F.col("alias").alias("_alias"))
    rows = rows.join(held, [group, "_slot"])
    coin = below(F.col("_total"), seed, *key, purpose=purpose + "c", mode=mode)
    return rows.withColumn("item", F.when(coin < F.col("own"), F.col("_item")).otherwise(F.col("_alias"))).drop("_slots", "_slot", "own", "_total", "_item", "_alias")


def by_cumulative(draws: DataFrame, items: DataFrame, group: str, weight: str, order: str, seed: int, key: list, purpose: str, mode: str) -> DataFrame:
    """Adds the chosen item's columns and ``rest`` (the target less the weight before it): inverse of the running sum."""
    run = Window.partitionBy(group).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    held = items.withColumn("_hi", F.sum(weight).over(run)).withColumn("_lo", F.col("_hi") - F.col(weight))
    totals = items.groupBy(group).agg(F.sum(weight).alias("_all")).where("_all > 0")
    rows = draws.join(totals, group).withColumn("_t", below(F.col("_all"), seed, *key, purpose=purpose, mode=mode))
    d, h = rows.alias("d"), held.alias("h")
    hit = (F.col(f"d.{group}") == F.col(f"h.{group}")) & (F.col("h._lo") <= F.col("d._t")) & (F.col("d._t") < F.col("h._hi"))
    rest = [F.col(f"h.{c}") for c in held.columns if c not in (group, "_lo", "_hi")]
    return d.join(h, hit).select("d.*", *rest, (F.col("d._t") - F.col("h._lo")).alias("rest")).drop("_all", "_t")
