"""Structured Streaming in front of the level store, and windowed counts of what arrives."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery

from ..operators.levels import LevelStore


def stream_of(spark: SparkSession, path: str, schema, per_batch: int = 1) -> DataFrame:
    """A stream over Parquet files of a folder, per_batch files at a time."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_batch).parquet(path)


def run(points: DataFrame, store: LevelStore, checkpoint: str) -> StreamingQuery:
    """Inserts every micro-batch; a batch that is sent again after a failure is not inserted twice."""
    return points.writeStream.foreachBatch(lambda df, batch: store.insert(df, batch)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def deduplicated(events: DataFrame, time: str, key: str, delay: str = "1 day") -> DataFrame:
    return events.withWatermark(time, delay).dropDuplicatesWithinWatermark([key])


def arrivals(events: DataFrame, time: str, width: str = "5 days", slide: str | None = None) -> DataFrame:
    """Rows by tumbling or sliding window of event time; works on streams (with a watermark) and tables."""
    return events.groupBy(F.window(time, width, slide) if slide else F.window(time, width)).agg(F.count("*").alias("n"))


def sessions(events: DataFrame, time: str, key: str, gap: str = "6 hours") -> DataFrame:
    return events.groupBy(F.session_window(time, gap), key).agg(F.count("*").alias("n"))


def reservoirs(events: DataFrame, key: str, pid: str, size: int, seed: int = 1) -> DataFrame:
    """Per key, the size rows with the smallest keyed numbers so far: a uniform sample that survives restarts."""
    import xxhash

    def step(k: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held = [tuple(x) for x in state.get[0]] if state.exists else []
        for f in frames:
            held += [(xxhash.xxh64_intdigest(f"{seed}|{p}") >> 12, int(p)) for p in f[pid]]
            held = sorted(set(held))[:size]
        state.update(([list(x) for x in held],))
        yield pd.DataFrame({key: [k[0]] * len(held), pid: [p for _, p in held]})

    return events.groupBy(key).applyInPandasWithState(step, f"{key} string, {pid} bigint", "held array<array<bigint>>", "update", "NoTimeout")
