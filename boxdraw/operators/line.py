"""Draws from intervals of one sorted line, uniform and weighted; also the dyadic half of dual trees."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import alias
from ..functions.rng import below
from ..plans.layouts import Index
from ..plans.storage import kept, positions, written


def sorted_line(points: DataFrame) -> DataFrame:
    """(pos, pid, c0, w) in order of (c0, pid)."""
    return written(positions(points.select("pid", "c0", "w"), ["c0", "pid"]).select("pos", "pid", "c0", "w"), "line")


def ranks(line: DataFrame, intervals: DataFrame) -> DataFrame:
    """(qid, k, s, t): positions [s, t) of the points in each closed interval lo0..hi0; none for empty ones."""
    hit = line.join(F.broadcast(intervals.select("qid", "k", "lo0", "hi0")), F.col("c0").between(F.col("lo0"), F.col("hi0")))
    return hit.groupBy("qid", "k").agg(F.min("pos").alias("s"), (F.max("pos") + 1).alias("t"))


def _streams(spans: DataFrame) -> DataFrame:
    return spans.where("k > 0").withColumn("j", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("k") - 1)))


def _result(line: DataFrame, rows: DataFrame) -> DataFrame:
    return rows.select("qid", F.col("j").alias("draw"), "pos").join(line, "pos").select("qid", "draw", "pid", "c0", "w")


def line_uniform(line: DataFrame, intervals: DataFrame, seed: int = 1, mode: str = "portable") -> DataFrame:
    """Uniform draws from intervals: ranks of the ends, then ranks at random."""
    rows = _streams(ranks(line, intervals))
    return _result(line, rows.withColumn("pos", F.col("s") + below(F.col("t") - F.col("s"), seed, "qid", "j", purpose="place", mode=mode)))


def dyadic_nodes(line: DataFrame, levels: int) -> DataFrame:
    """(level, block, wsum): weights of all aligned blocks of 2**level positions."""
    base = line.select("pos", "w").withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels))))
    return base.groupBy("level", F.call_function("shiftright", F.col("pos"), F.col("level")).alias("block")).agg(F.sum("w").cast("bigint").alias("wsum"))


def dyadic_pieces(spans: DataFrame, levels: int) -> DataFrame:
    """(.., level, block): the aligned blocks that make up [s, t), at most two of a size."""
    size = F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("level"))
    rows = spans.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels))))
    rows = rows.withColumns({"_a": F.call_function("div", F.col("s") + size - 1, size), "_b": F.call_function("div", F.col("t"), size)}).where("_a < _b")
    left, right = F.col("_a") % 2 == 1, F.col("_b") % 2 == 1
    both = F.filter(F.array(F.when(left, F.col("_a")), F.when(right, F.col("_b") - 1)), lambda x: x.isNotNull())
    return rows.withColumn("block", F.explode(both)).drop("_a", "_b")


def _levels(n: int) -> int:
    return max(1, n).bit_length()


def _walk(rows: DataFrame, nodes: DataFrame, levels: int, seed: int, mode: str) -> DataFrame:
    """Walks (qid, j, level, block) down to single positions by the weights of the left halves."""
    left = nodes.select((F.col("level") + 1).alias("level"), F.call_function("div", F.col("block"), F.lit(2).cast("bigint")).alias("block"), F.col("wsum").alias("_left"), (F.col("block") % 2).alias("_odd")).where("_odd = 0").drop("_odd")
    total = nodes.select("level", "block", F.col("wsum").alias("_all"))
    both = written(total.join(left, ["level", "block"], "left").where("level > 0"), "halves")
    for level in range(levels, 0, -1):
        here = both.where(F.col("level") == level).select(F.col("block").alias("_block"), "_all", "_left")
        rows = rows.join(here, (F.col("level") == level) & (F.col("block") == F.col("_block")), "left")
        goes_left = below(F.col("_all"), seed, "qid", "j", purpose=f"half{level}", mode=mode) < F.coalesce("_left", F.lit(0))
        at = F.col("level") == level
        rows = rows.withColumns({"block": F.when(at, F.col("block") * 2 + F.when(goes_left, 0).otherwise(1)).otherwise(F.col("block")), "level": F.when(at, F.lit(level - 1)).otherwise(F.col("level"))}).drop("_block", "_all", "_left")
    return rows.withColumn("pos", F.col("block"))


def _choose_piece(rows: DataFrame, spans: DataFrame, nodes: DataFrame, levels: int, group: str, seed: int, mode: str) -> DataFrame:
    pieces = dyadic_pieces(spans.select(group, "s", "t").distinct(), levels).join(nodes, ["level", "block"])
    pieces = written(pieces.withColumn("piece", F.col("level") * F.lit(1 << 48) + F.col("block")), "pieces")
    table = alias.build_sql(pieces, group, "piece", "wsum")
    rows = alias.draw(rows, table, group, seed, ["qid", "j"], "piece", mode)
    return rows.withColumns({"level": F.call_function("shiftright", F.col("item"), F.lit(48)).cast("int"), "block": F.col("item").bitwiseAND(F.lit((1 << 48) - 1))}).drop("item")


def line_weighted_dyadic(line: DataFrame, intervals: DataFrame, seed: int = 1, mode: str = "portable") -> DataFrame:
    """Weighted draws: alias over the dyadic pieces of the interval, then a walk down the halves; no refusals."""
    n = line.count()
    nodes = written(dyadic_nodes(line, _levels(n)), "dyadic")
    spans = written(ranks(line, intervals), "spans")
    rows = _choose_piece(_streams(spans), spans, nodes, _levels(n), "qid", seed, mode)
    return _result(line, _walk(rows, nodes, _levels(n), seed, mode))


def line_weighted_alias_per_node(line: DataFrame, intervals: DataFrame, seed: int = 1, mode: str = "portable") -> DataFrame:
    """As above with an alias table over all points of every block: n log n space, constant time a draw."""
    n = line.count()
    levels = _levels(n)
    nodes = written(dyadic_nodes(line, levels), "dyadic")
    spans = written(ranks(line, intervals), "spans")
    rows = _choose_piece(_streams(spans), spans, nodes, levels, "qid", seed, mode)
    rows = rows.withColumn("g", F.col("level") * F.lit(1 << 48) + F.col("block"))
    members = line.select("pos", "w").withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels))))
    members = members.withColumn("g", F.col("level") * F.lit(1 << 48) + F.call_function("shiftright", F.col("pos"), F.col("level")))
    table = alias.build_sql(members.join(rows.select("g").distinct(), "g", "left_semi"), "g", "pos", "w")
    return _result(line, alias.draw(rows, table, "g", seed, ["qid", "j"], "point", mode).withColumnRenamed("item", "pos"))


def line_weighted_grouped(line: DataFrame, intervals: DataFrame, seed: int = 1, mode: str = "portable", group: int | None = None) -> DataFrame:
    """Two levels: groups of about log2(n)**2 points; whole groups through dyadic tables over groups, ends point by point."""
    n = line.count()
    g = group or max(4, _levels(n) ** 2)
    of = lambda c: F.call_function("div", F.col(c), F.lit(g).cast("bigint"))
    sums = line.groupBy(of("pos").alias("pos")).agg(F.sum("w").alias("w"))
    levels = _levels(-(-n // g))
    nodes = written(dyadic_nodes(sums, levels), "groups")
    spans = written(ranks(line, intervals), "spans")
    whole = spans.select("qid", "k", F.call_function("div", F.col("s") + (g - 1), F.lit(g).cast("bigint")).alias("s"), of("t").alias("t"))
    pieces = dyadic_pieces(whole, levels).join(nodes, ["level", "block"]).select("qid", (F.lit(1 << 60) + F.col("level") * F.lit(1 << 48) + F.col("block")).alias("piece"), "wsum")
    ends = line.join(F.broadcast(spans), (F.col("pos") >= F.col("s")) & (F.col("pos") < F.col("t")))
    ends = ends.where((of("pos") * g < F.col("s")) | ((of("pos") + 1) * g > F.col("t"))).select("qid", F.col("pos").alias("piece"), F.col("w").alias("wsum"))
    table = alias.build_sql(written(pieces.union(ends), "pieces"), "qid", "piece", "wsum")
    rows = alias.draw(_streams(spans).drop("s", "t"), table, "qid", seed, ["qid", "j"], "piece", mode)
    big = F.col("item") >= F.lit(1 << 60)
    inner = F.col("item") - F.lit(1 << 60)
    rows = rows.withColumns({"level": F.when(big, F.call_function("shiftright", inner, F.lit(48)).cast("int")).otherwise(F.lit(-1)), "block": F.when(big, inner.bitwiseAND(F.lit((1 << 48) - 1)))})
    done = _walk(rows.where("level >= 0"), nodes, levels, seed, mode).drop("item").withColumnRenamed("pos", "g")
    points = alias.build_sql(line.select(of("pos").alias("g"), "pos", "w"), "g", "pos", "w")
    done = alias.draw(done.select("qid", "j", "g"), points, "g", seed, ["qid", "j"], "point", mode).select("qid", "j", F.col("item").alias("pos"))
    return _result(line, done.union(rows.where("level < 0").select("qid", "j", F.col("item").alias("pos"))))


def dyadic_draw(idx: Index, rows: DataFrame, seed: int, mode: str) -> DataFrame:
    """The second half of a dual tree: a weighted place in the run [item, to) of each row."""
    levels = _levels(idx.n)
    nodes = kept(idx.layout.sparkSession, ("dyadic", idx.token), lambda: written(dyadic_nodes(idx.layout, levels), "dyadic"))
    rows = rows.withColumns({"s": F.col("item"), "t": F.col("to"), "run": F.concat_ws(":", "item", "to")}).drop("item")
    rows = written(rows, "chosen")
    rows = _choose_piece(rows, rows, nodes, levels, "run", seed, mode)
    return _walk(rows, nodes, levels, seed, mode)


def running_draw(idx: Index, rows: DataFrame, seed: int, mode: str) -> DataFrame:
    """A weighted place in each row's run by inverting running weights: leaf first, then inside the leaf."""
    leaves = idx.nodes.where("is_leaf").select(F.col("node").alias("leaf"), F.col("lo").alias("l_lo"), "wsum")
    order = Window.orderBy("l_lo").rowsBetween(Window.unboundedPreceding, 0)
    leaves = kept(idx.layout.sparkSession, ("running", idx.token), lambda: written(leaves.withColumn("w_hi", F.sum("wsum").over(order)).withColumn("w_lo", F.col("w_hi") - F.col("wsum")).drop("wsum"), "running"))
    rows = rows.join(F.broadcast(leaves.select(F.col("l_lo").alias("item"), F.col("w_lo").alias("base"))), "item")
    rows = rows.withColumn("target", F.col("base") + below(F.col("mass"), seed, "qid", "j", purpose="weight", mode=mode))
    rows = rows.join(F.broadcast(leaves), (F.col("w_lo") <= F.col("target")) & (F.col("target") < F.col("w_hi")))
    inside = Window.partitionBy("leaf").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    runs = idx.layout.select("leaf", "pos", "w").withColumn("p_hi", F.sum("w").over(inside)).withColumn("p_lo", F.col("p_hi") - F.col("w")).drop("w")
    hit = (F.col("p_lo") <= F.col("target") - F.col("w_lo")) & (F.col("target") - F.col("w_lo") < F.col("p_hi"))
    return rows.join(runs, "leaf").where(hit).drop("leaf", "p_lo", "p_hi", "w_lo", "w_hi", "base", "target", "l_lo")
