"""SQL surface: table functions over saved draws and covers of a registered index."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .layouts import Index


@udtf(returnType="qid bigint, node bigint, lo bigint, hi bigint, interior boolean")
class CoverOf:
    """cover_of(TABLE(boxes joined with nodes)): keeps the rows that belong to a cover, in a single pass.

    Input rows: qid, node, lo, hi, is_leaf, n_inside, n_parent_inside (booleans), met nodes only.
    """

    def eval(self, row):
        if not row["n_parent_inside"] and (row["n_inside"] or row["is_leaf"]):
            yield row["qid"], row["node"], row["lo"], row["hi"], row["n_inside"]


def register(spark: SparkSession, idx: Index, name: str) -> None:
    """Views <name>_layout and <name>_nodes, and the table function cover_of."""
    idx.register(name)
    spark.udtf.register("cover_of", CoverOf)


def cover_sql(name: str, boxes: str, d: int) -> str:
    """SQL text of the cover of a table of boxes over a registered index."""
    met = " AND ".join(f"n.b_lo{i} <= b.hi{i} AND n.b_hi{i} >= b.lo{i}" for i in range(d))
    inner = " AND ".join(f"n.b_lo{i} >= b.lo{i} AND n.b_hi{i} <= b.hi{i}" for i in range(d))
    outer = " AND ".join(f"n.p_lo{i} >= b.lo{i} AND n.p_hi{i} <= b.hi{i}" for i in range(d))
    return f"SELECT * FROM cover_of(TABLE(SELECT b.qid, n.node, n.lo, n.hi, n.is_leaf, ({inner}) AS n_inside, ({outer}) AS n_parent_inside FROM {boxes} b JOIN {name}_nodes n ON {met}))"
