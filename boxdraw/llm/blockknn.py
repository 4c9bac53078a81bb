"""Exact nearest neighbours of a query set by a block matrix join with int8 tiles.

Vectors are coded as int8 with one scale each.  A tile is the product of a block of query codes and a
block of candidate codes; with the scales it gives every inner product up to a bound on the error of
coding.  A candidate whose upper bound lies below the k-th best lower bound of its query cannot be among
the k nearest; the others are computed again from the original vectors in double precision (components
added in order) and go through a heap of k for each query.  The blocks form a grid of cells: a task walks
the query blocks of a cell one after another, each over all candidate blocks of the cell, and hands on what
the heaps hold; these are merged by rank.  The sides of the grid follow the sizes of both sets, so that few
bytes are copied.

Null vectors, vectors with a null or non-finite component and zero vectors take no part.  A query meets
only candidates of its own length.  Rows that share the query's vec_id count as the query's own.
"""

from __future__ import annotations

from collections.abc import Iterator
from heapq import heappush, heapreplace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import partitions, table, written

QUERY_BLOCK = 512
BLOCK = 4096

_BLOCKS = "dim int, block bigint, ids binary, vectors binary"


def usable(vectors: DataFrame) -> DataFrame:
    """Rows (vec_id, v ARRAY<DOUBLE>) that take part."""
    v = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("v")).where("vec_id is not null and v is not null and size(v) > 0")
    good = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return v.where(good & F.exists("v", lambda x: x != 0))


def blocks(vectors: DataFrame, size: int) -> DataFrame:
    """Vectors packed in blocks of at most size rows of one length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        held: dict[int, list] = {}
        made = TaskContext.get().partitionId() << 32

        def flush(dim: int, rows: int) -> pa.RecordBatch:
            nonlocal made
            ids, data = (np.concatenate(x) for x in zip(*held[dim]))
            held[dim] = [(ids[rows:], data[rows:])]
            made += 1
            return pa.RecordBatch.from_arrays([pa.array([dim], pa.int32()), pa.array([made], pa.int64()), pa.array([ids[:rows].tobytes()], pa.binary()), pa.array([data[:rows].tobytes()], pa.binary())], ["dim", "block", "ids", "vectors"])

        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False).astype("i8")
            lists = batch.column(1)
            lengths = np.diff(lists.offsets.to_numpy())
            flat = lists.flatten().to_numpy(zero_copy_only=False)
            starts = np.concatenate(([0], np.cumsum(lengths)))
            for dim in np.unique(lengths).tolist():
                rows = np.flatnonzero(lengths == dim)
                held.setdefault(dim, []).append((ids[rows], flat[starts[rows][:, None] + np.arange(dim)].reshape(len(rows), dim)))
                while sum(len(x) for x, _ in held[dim]) >= size:
                    yield flush(dim, size)
        for dim in held:
            if sum(len(x) for x, _ in held[dim]):
                yield flush(dim, size)

    return vectors.select("vec_id", "v").mapInArrow(run, _BLOCKS)


def code(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """int8 codes, scale of each row, and its sum of absolute values."""
    scale = np.maximum(np.abs(x).max(axis=1) / 127.0, np.finfo(np.float64).tiny)  # of denormal rows it would be 0
    return np.rint(x / scale[:, None]).astype(np.int8), scale, np.abs(x).sum(axis=1)


def exact(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Inner products of paired rows, components added in order."""
    out = np.zeros(len(q))
    for j in range(q.shape[1]):
        out += q[:, j] * x[:, j]
    return out


class Best:
    """A heap of the k best (score, -id) of each query of one block so far."""

    def __init__(self, ids: np.ndarray, q: np.ndarray, k: int):
        self.ids, self.q, self.k = ids, q, k
        self.codes, self.scale, self.mass = code(q)
        self.coded_mass = np.abs(self.codes.astype(np.float64)).sum(axis=1) * self.scale
        self.wide = self.codes.astype(np.float32 if q.shape[1] <= 1000 else np.float64)
        self.least = np.full(len(ids), -np.inf)
        self.heaps: list[list[tuple[float, int]]] = [[] for _ in ids]

    def tile(self, ids: np.ndarray, x: np.ndarray, coded: tuple) -> None:
        codes, scale, mass = coded
        about = (self.wide @ codes.astype(self.wide.dtype).T) * (self.scale[:, None] * scale)
        error = 0.5 * (self.scale[:, None] * mass + self.coded_mass[:, None] * scale) * (1 + 1e-6) + 1e-12 * (self.mass[:, None] * mass)
        lower, upper = about - error, about + error
        own = self.ids[:, None] == ids
        lower[own] = upper[own] = -np.inf
        bar = self.least.copy()
        if lower.shape[1] >= self.k:
            bar = np.maximum(bar, np.partition(lower, -self.k, axis=1)[:, -self.k])
        a, b = np.nonzero((upper >= bar[:, None]) & ~own)
        if not len(a):
            return
        score = np.concatenate([exact(self.q[a[i : i + 65536]], x[b[i : i + 65536]]) for i in range(0, len(a), 65536)])
        beats = score >= self.least[a]
        for i, item in zip(a[beats].tolist(), zip(score[beats].tolist(), (-ids[b[beats]]).tolist())):
            heap = self.heaps[i]
            if len(heap) < self.k:
                heappush(heap, item)
            elif item > heap[0]:
                heapreplace(heap, item)
            if len(heap) == self.k:
                self.least[i] = heap[0][0]

    def rows(self) -> pa.RecordBatch:
        found = [(q, -v, s) for q, heap in zip(self.ids.tolist(), self.heaps) for s, v in heap]
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in found], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.float64()))], ["query_id", "vec_id", "score"])


def nearest(vectors: DataFrame, is_query: Column, k: int, query_block: int = QUERY_BLOCK, block: int = BLOCK) -> DataFrame:
    """(query_id, rank, vec_id, score): the k largest inner products of each query among all other rows."""
    spark = vectors.sparkSession
    every = usable(vectors)
    c, q = written(blocks(every, block), "candidates"), written(blocks(every.where(is_query), query_block), "queries")
    cells = partitions(spark)
    share = (q.count() * query_block + 1) / (c.count() * block + 1)
    q_side = max(1, min(cells, round((cells * share) ** 0.5)))
    c_side = -(-cells // q_side)
    own = lambda side: F.pmod(F.xxhash64("block"), F.lit(side)).cast("int")
    c = c.withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(q_side - 1)))).withColumn("g", F.col("g") * c_side + own(c_side))
    q = q.select("dim", F.col("block").alias("q"), F.col("ids").alias("q_ids"), F.col("vectors").alias("q_vectors"), own(q_side).alias("_row"), F.explode(F.sequence(F.lit(0), F.lit(c_side - 1))).alias("g"))
    q = q.withColumn("g", F.col("_row") * c_side + F.col("g")).drop("_row")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, best = None, None
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1).to_pylist()[0]
                if now != row["q"]:
                    if best is not None:
                        yield best.rows()
                    now, best = row["q"], Best(np.frombuffer(row["q_ids"], "i8"), np.frombuffer(row["q_vectors"]).reshape(-1, row["dim"]), k)
                x = np.frombuffer(row["vectors"]).reshape(-1, row["dim"])
                best.tile(np.frombuffer(row["ids"], "i8"), x, code(x))
        if best is not None:
            yield best.rows()

    # the left side of a merge join is walked once: each query block meets all candidates of its cell in a row
    tiles = q.join(c.hint("merge"), ["g", "dim"]).select("dim", "block", "ids", "vectors", "q", "q_ids", "q_vectors")
    found = tiles.mapInArrow(run, "query_id bigint, vec_id bigint, score double")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op8_block_knn(spark: SparkSession, sf_dir: str, k: int = 20) -> DataFrame:
    """The 20 nearest of every twentieth vector among all others."""
    return nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, k)
