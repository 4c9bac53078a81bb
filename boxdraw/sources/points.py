"""Point sets over the given tables: pid, integer coordinates c0.. and an integer weight w."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.storage import kept, positions, written

LINE_COLUMNS = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
DAY0 = "1995-01-01"


@dataclass(frozen=True)
class PointSpec:
    """How a table becomes points: an id, one SQL expression for each axis, and one for the weight."""

    pid: str
    axes: tuple[str, ...]
    weight: str = "1"

    def load(self, df: DataFrame) -> DataFrame:
        axes = [F.expr(f"CAST({a} AS BIGINT)").alias(f"c{i}") for i, a in enumerate(self.axes)]
        return df.select(F.expr(self.pid).cast("bigint").alias("pid"), *axes, F.expr(f"CAST({self.weight} AS BIGINT)").alias("w"))


def days(column: str) -> str:
    return f"datediff(CAST({column} AS DATE), DATE '{DAY0}')"


LINE_AXES = ("round(l_extendedprice * 100)", days("l_shipdate"), "l_quantity", "round(l_discount * 100)", "round(l_tax * 100)", "l_partkey", "l_suppkey")


def quarantine(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(usable, refused): a null pid, coordinate or weight, and a negative weight, are refused."""
    bad = F.col("w") < 0
    for c in points.columns:
        bad = bad | F.col(c).isNull()
    bad = F.coalesce(bad, F.lit(True))
    return points.where(~bad), points.where(bad)


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lineitem_space(spark: SparkSession, sf_dir: str, d: int = 2, weight: str = "l_linenumber") -> DataFrame:
    ranked = kept(spark, ("lines", sf_dir), lambda: written(positions(_read(spark, sf_dir, "lineitem").select(*LINE_COLUMNS), LINE_COLUMNS, "rank"), "lines"))
    return PointSpec("rank + 1", LINE_AXES[:d], weight).load(ranked)


def lineitem_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lineitem_space(spark, sf_dir, 2, "l_quantity")


def orders_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders by price and day; the weight sums the quantity of an order's items, 0 without any."""
    sums = _read(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sum("l_quantity").alias("q"))
    orders = _read(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice", "o_orderdate")
    joined = orders.join(sums, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    return PointSpec("o_orderkey", ("round(o_totalprice * 100)", days("o_orderdate")), "coalesce(q, 0)").load(joined)


def events_plane(spark: SparkSession, sf_dir: str, weight: str = "k") -> DataFrame:
    """Events by second and value; weight k+1 of the properties, or the events of the same user."""
    events = _read(spark, sf_dir, "events").select("event_id", "ts", "user_id", "value", "props")
    if weight == "user":
        events = events.join(events.groupBy("user_id").agg(F.count("*").alias("n")), "user_id")
    second = "floor(timestampdiff(MICROSECOND, TIMESTAMP_NTZ '2024-01-01 00:00:00', CAST(ts AS TIMESTAMP_NTZ)) / 1000000)"
    return PointSpec("event_id", (second, "round(value * 100)"), "n" if weight == "user" else "CAST(get_json_object(props, '$.k') AS BIGINT) + 1").load(events)


def embedding_space(spark: SparkSession, sf_dir: str, d: int = 2) -> DataFrame:
    axes = tuple(f"floor((CAST(embedding[{i}] AS DOUBLE) + 1) * 32768)" for i in range(d))
    return PointSpec("vec_id", axes, "label + 1").load(_read(spark, sf_dir, "embeddings"))


def docs_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    return PointSpec("doc_id", ("n_chars",), "1").load(_read(spark, sf_dir, "documents"))


SETS = {"lineitem_plane": lineitem_plane, "orders_plane": orders_plane, "events_plane": events_plane, "docs_line": docs_line}


def from_files(spark: SparkSession, path: str, spec: PointSpec, fmt: str = "parquet", **options) -> DataFrame:
    """Points from any format Spark reads (csv, json, parquet, orc)."""
    return spec.load(spark.read.format(fmt).options(**options).load(path))
