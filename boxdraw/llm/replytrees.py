"""Chat formatting from reply trees, in DataFrame functions alone.

Messages (tree_id, node_id, parent_id, role, text, score) form trees.  Iterative self-joins double
the reach of every node's jump to an ancestor, summing scores and depth on the way; so a tree of depth
d takes about log2(d) joins.  Leaves are ranked by the mean score of their branch, and the nodes on the
chosen branches are listed by following the jumps from the longest to the shortest.  Each chosen branch
becomes one conversation.

A node whose parent is null or absent is a root.  Nodes that reach no root (a cycle) and nodes without
tree_id belong to no branch.  Null text and null role count as empty.  Equal rows stay as separate nodes.
Turns without conv_id make one conversation, whose conv_id is null.

The template marks a turn as ``<s>`` role ``[INST]`` text ``[/INST]</s>``.  Inside a role or a text each
control string gets one backslash after its first character, on top of any that stand there already;
taking one away again restores the text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import table, written

# fixed values: the control strings of the template
TURN, TEXT, END_TEXT, END_TURN = "<s>", "[INST]", "[/INST]", "</s>"
MARKS = len(TURN + TEXT + END_TEXT + END_TURN)
_PLAIN = r"(<)(\\*+)(/?s>)|(\[)(\\*+)(/?INST\])"
_ESCAPED = r"(<)\\(\\*+)(/?s>)|(\[)\\(\\*+)(/?INST\])"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, _PLAIN, r"$1$4\\$2$5$3$6")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, _ESCAPED, "$1$4$2$5$3$6")


def branches(nodes: DataFrame, n_best: int | None = 1) -> DataFrame:
    """(tree_id, leaf_id, rank, node_id, depth) of the n_best branches of each tree (None: all).

    nodes has tree_id, node_id, parent_id and score; ranks go by mean score, then smaller leaf_id.
    """
    known = nodes.select("tree_id", F.col("node_id").alias("parent_id"), F.lit(True).alias("known")).dropDuplicates()
    state = nodes.select("tree_id", "node_id", "parent_id", F.coalesce("score", F.lit(0.0)).cast("double").alias("total"))
    state = state.join(known, ["tree_id", "parent_id"], "left").select("tree_id", "node_id", F.when(F.col("known"), F.col("parent_id")).alias("up"), "total")
    state = state.withColumn("depth", F.col("up").isNotNull().cast("bigint"))
    state = written(state, "jumps")
    inner = state.select("tree_id", F.col("up").alias("node_id")).where("node_id is not null").dropDuplicates()
    leaves = state.join(inner, ["tree_id", "node_id"], "left_anti").select("tree_id", F.col("node_id").alias("leaf_id"))
    jumps, reach = [state.select("tree_id", "node_id", "up")], 1
    size = nodes.groupBy("tree_id").count().agg(F.max("count")).first()[0] or 0
    while reach < size and not state.where("up is not null").isEmpty():
        far = state.select("tree_id", F.col("node_id").alias("up"), F.col("up").alias("up2"), F.col("total").alias("total2"), F.col("depth").alias("depth2"))
        further = state.where("up is not null").join(far, ["tree_id", "up"]).select("tree_id", "node_id", F.col("up2").alias("up"), (F.col("total") + F.col("total2")).alias("total"), (F.col("depth") + F.col("depth2")).alias("depth"))
        state = written(further.unionByName(state.where("up is null")), "jumps")
        reach *= 2
        jumps.append(state.select("tree_id", "node_id", "up").where("up is not null"))
    ends = state.where("up is null").select("tree_id", "node_id", "depth", (F.col("total") / (F.col("depth") + 1)).alias("mean_score"))
    ranked = leaves.join(ends.withColumnRenamed("node_id", "leaf_id"), ["tree_id", "leaf_id"])
    ranked = ranked.withColumn("rank", F.row_number().over(Window.partitionBy("tree_id").orderBy(F.desc("mean_score"), "leaf_id")))
    chosen = ranked if n_best is None else ranked.where(F.col("rank") <= n_best)
    path = written(chosen.select("tree_id", "leaf_id", "rank", F.col("leaf_id").alias("node_id"), "depth"), "paths")
    for i in reversed(range(len(jumps))):
        up = path.join(jumps[i].where("up is not null"), ["tree_id", "node_id"]).select("tree_id", "leaf_id", "rank", F.col("up").alias("node_id"), (F.col("depth") - (1 << i)).alias("depth"))
        path = written(path.unionByName(up), "paths")
    return path


def conversations(messages: DataFrame, n_best: int | None = 1) -> DataFrame:
    """One row per chosen branch: tree_id, leaf_id, rank, n_turns, formatted, loss.

    loss lists the spans (start, length) in code points of the assistant's escaped texts in formatted.
    """
    nodes = messages.select("tree_id", "node_id", "parent_id", "score")
    path = branches(nodes, n_best)
    said = messages.select("tree_id", "node_id", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    said = said.select("tree_id", "node_id", (F.col("role") == "assistant").alias("own"), escape(F.col("role")).alias("role"), escape(F.col("text")).alias("text"))
    turn = F.concat(F.lit(TURN), "role", F.lit(TEXT), "text", F.lit(END_TEXT + END_TURN))
    rows = path.join(said, ["tree_id", "node_id"]).withColumn("turn", turn)
    rows = rows.groupBy("tree_id", "leaf_id", "rank").agg(F.array_sort(F.collect_list(F.struct("depth", "own", "turn", F.char_length("role").alias("r"), F.char_length("text").alias("t")))).alias("turns"))
    ends = F.aggregate("turns", F.array(F.lit(0)), lambda acc, x: F.concat(acc, F.array(F.element_at(acc, -1) + x["r"] + x["t"] + MARKS)))
    spans = F.zip_with("turns", F.slice("starts", F.lit(1), F.size("turns")), lambda x, s: F.struct(x["own"].alias("own"), (s + x["r"] + len(TURN + TEXT)).alias("start"), x["t"].alias("length")))
    return rows.withColumn("starts", ends).select(
        "tree_id", "leaf_id", "rank", F.size("turns").cast("bigint").alias("n_turns"), F.array_join(F.transform("turns", lambda x: x["turn"]), "").alias("formatted"),
        F.transform(F.filter(spans, lambda x: x["own"]), lambda x: F.struct(x["start"].alias("start"), x["length"].alias("length"))).alias("loss"),
    )


def read_back(formatted: Column) -> Column:
    """ARRAY<STRUCT<role, text>> of the turns in a formatted conversation."""
    turns = F.filter(F.split(formatted, END_TURN), lambda x: x != "")
    return F.transform(turns, lambda x: F.struct(
        unescape(F.substring_index(F.substring(x, F.lit(len(TURN) + 1), F.char_length(x)), TEXT, 1)).alias("role"),
        unescape(F.substring_index(F.substring_index(x, TEXT, -1), END_TEXT, 1)).alias("text"),
    ))


def linear_messages(convs: DataFrame) -> DataFrame:
    """A table of turns as trees without forks: each turn replies to the one before it.

    tree_id is a struct of conv_id and whether it is null, so that turns without conv_id are kept.
    """
    order = Window.partitionBy("conv_id").orderBy("turn", F.coalesce("role", F.lit("")), F.coalesce("text", F.lit("")))
    rows = convs.select("conv_id", "role", "text", F.row_number().over(order).cast("bigint").alias("node_id"))
    tree = F.struct(F.col("conv_id").isNull().alias("none"), F.coalesce("conv_id", F.lit(0)).alias("id")).alias("tree_id")
    return rows.select(tree, "node_id", F.when(F.col("node_id") > 1, F.col("node_id") - 1).alias("parent_id"), "role", "text", F.lit(0.0).alias("score"))


def op3_reply_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations formatted, and digests of what is read back from the output."""
    convs = table(spark, sf_dir, "conversations").select("conv_id", F.col("turn").cast("bigint"), "role", "text")
    trap = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-7, 0, "user", trap), (-7, 1, "assistant", trap)], "conv_id bigint, turn bigint, role string, text string")
    messages = written(linear_messages(convs.unionByName(extra)), "messages")
    out = conversations(messages)
    loss = F.transform("loss", lambda x: unescape(F.substring(F.col("formatted"), x["start"] + 1, x["length"])))
    out = out.select(F.when(~F.col("tree_id.none"), F.col("tree_id.id")).alias("conv_id"), "formatted", read_back(F.col("formatted")).alias("turns"), F.array_join(loss, "").alias("learned"))
    return out.select(
        "conv_id", F.size("turns").cast("bigint").alias("n_turns"),
        F.sha2(F.encode(F.array_join(F.transform("turns", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), ""), "UTF-8"), 256).alias("turns_sha256"),
        F.char_length("learned").cast("bigint").alias("loss_chars"), F.sha2(F.encode("learned", "UTF-8"), 256).alias("loss_sha256"), F.char_length("formatted").cast("bigint").alias("formatted_chars"),
    )
