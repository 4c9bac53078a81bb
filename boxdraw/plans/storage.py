"""Tables kept in the shared folder, and positions of rows in a distributed order."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
from collections.abc import Callable
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own: list[str] = []
_kept: dict[tuple, object] = {}
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_scope: ContextVar[str | None] = ContextVar("scope", default=None)


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; only in local mode a temporary one where that is unset."""
    if folder := spark.conf.get("spark.checkpoint.dir", None):
        return folder.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _own:
        _own.append(tempfile.mkdtemp(prefix="boxdraw-"))
        atexit.register(lambda pid: os.getpid() == pid and shutil.rmtree(_own[0], ignore_errors=True), os.getpid())
    return f"file://{_own[0]}"


def written(df: DataFrame, name: str) -> DataFrame:
    """The rows as a table in the shared folder: computed once, and read again after a loss.

    The shuffle files of the write go when it ends, as nothing reads them again.
    """
    path, conf = f"{_scope.get() or shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex[:12]}", df.sparkSession.conf
    before = conf.get(_CLEANUP)
    conf.set(_CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        conf.set(_CLEANUP, before)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def stored_bytes(table: DataFrame) -> int:
    """Bytes of the files of a written table."""
    spark, total = table.sparkSession, 0
    for name in table.inputFiles():
        path = spark._jvm.org.apache.hadoop.fs.Path(name)
        total += path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).getLen()
    return total


def settled(spark: SparkSession, name: str, make: Callable[[], DataFrame]) -> DataFrame:
    """The rows of make() as a written table; all tables that make() wrote on the way are deleted."""
    folder = f"{_scope.get() or shared_dir(spark)}/work-{uuid.uuid4().hex[:12]}"
    token = _scope.set(folder)
    try:
        rows = make()
        _scope.reset(token)
        token = None
        return written(rows, name)
    finally:
        if token is not None:
            _scope.reset(token)
        path = spark._jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def kept(spark: SparkSession, key: tuple, make):
    """make() once for each session and key; what it returns should rest on written tables."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def positions(df: DataFrame, order: list[str], name: str = "pos") -> DataFrame:
    """Adds 0-based positions in the order of columns that together are unique.

    One range-partitioned sort; the counts of the partitions (one number each) give the offsets.
    """
    spark = df.sparkSession
    ordered = df.repartitionByRange(*order).sortWithinPartitions(*order)
    ordered = written(ordered.withColumns({"_p": F.spark_partition_id(), "_i": F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))}), "ordered")
    counts = sorted((r["_p"], r["n"]) for r in ordered.groupBy("_p").agg(F.count("*").alias("n")).collect())
    offsets, total = [], 0
    for p, n in counts:
        offsets.append((p, total))
        total += n
    small = spark.createDataFrame(offsets or [(0, 0)], "_p int, _offset bigint")
    return ordered.join(F.broadcast(small), "_p").withColumn(name, F.col("_offset") + F.col("_i")).drop("_p", "_i", "_offset")
