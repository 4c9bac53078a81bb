"""Shared helpers: reading a table, and tables written in the shared folder to cut lineage."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.storage import settled, shared_dir, written

__all__ = ["keyed", "partitions", "plain_text", "settled", "shared_path", "small_batches", "table", "written"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def small_batches(spark: SparkSession) -> None:
    """Hands rows to Python in batches of a few megabytes, however long the texts; a setting of the running session."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "4m")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "2000")


def plain_text(col: str = "text") -> Column:
    return F.coalesce(F.col(col), F.lit(""))


def _from_files(docs: DataFrame) -> bool:
    """Whether the rows are those of files, each at most once."""
    plan = docs._jdf.queryExecution().analyzed()
    while plan.nodeName() in ("Project", "Filter", "SubqueryAlias"):
        plan = plan.children().head()
    return plan.nodeName() == "LogicalRelation" and bool(docs.inputFiles())


def keyed(docs: DataFrame) -> DataFrame:
    """docs with _row, a number of their own for each row, the same whenever the rows are read.

    For rows of files it is made of the number of the file and the place in it; other rows are written first.
    """
    if not _from_files(docs):
        return written(docs.withColumn("_row", F.monotonically_increasing_id()), "keyed")
    files = sorted(r[0] for r in docs.select("_metadata.file_path").distinct().collect())  # as many as the driver has listed
    names = F.broadcast(docs.sparkSession.createDataFrame(list(enumerate(files)), "_i bigint, _file string"))
    rows = docs.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_at")).join(names, "_file")
    return rows.select(*docs.columns, F.shiftleft("_i", 34).bitwiseOR(F.col("_at")).alias("_row"))
