"""N-gram Jaccard self-join of documents, exact, light and heavy sets apart.

A document's set holds its distinct shingles of five words.  Two documents link at a similarity of 0.75
or more.  Sets of at most ``boundary`` shingles are light: each enumerates all its subsets of the sizes
that a link with another light set needs, so linked sets share a subset.  Larger, heavy sets, and light
ones that a heavy one may link with, enter inverted lists: shingles are ordered from rare to frequent,
and the first ones up to the length that a link must reach into are listed.  The boundary is the one of
least estimated cost, from the numbers of sets by size and the mean length of a list.

Frequency comes from counts over all documents: each task sends the sorted 32-bit hashes of its shingles
as two bytes each, and the ``HOT`` most frequent ones above ``HOT_FROM`` come back (a fixed bound).  The
order only decides the cost; any order gives the same links.  A list of a hot shingle is dealt over as
many salts as its length asks for.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import partitions, settled, small_batches, table, written
from .neardup import Shingler, class_key, hub_join, linked, mix, multiple, slabs, small, sort_parts

HOT = 1 << 17
HOT_FROM = 16
LIST_ROWS = 20_000
#: Classes that a task remembers as listed; a class listed again costs rows and changes nothing.
LISTED = 200_000
#: Hashes that a task holds before it hands their counts on.
COUNTED = 1_000_000
MOST_LIGHT = 12
TOKEN_BITS = 44
#: A token holds the rank of a shingle by frequency above this bit, its hash below: sorting tokens sorts by both.
RANK_FROM = 46


def need(s: int, t: int) -> int:
    """Shingles that sets of s and t must share to link."""
    return -(-3 * (s + t) // 7)


def subset_sizes(s: int, boundary: int) -> list[tuple[int, int]]:
    """(partner's size, subset size) for the light partners of a light set."""
    return [(t, need(s, t)) for t in range(-(-3 * s // 4), min(boundary, 4 * s // 3) + 1) if t > 0]


def prefix(s: int) -> int:
    """How many of the first shingles of a set one shared with any linked set must be among."""
    return s - (3 * s + 3) // 4 + 1


def boundary(sizes: dict[int, int], mean_list: float) -> int:
    """The largest light size of least estimated cost."""

    def cost(b: int) -> float:
        light = sum(n * sum(comb(s, c) for _, c in subset_sizes(s, b)) for s, n in sizes.items() if s <= b)
        return light + sum(n * prefix(s) * (1 + mean_list) for s, n in sizes.items() if s > b or 4 * s // 3 > b)

    return min(range(MOST_LIGHT + 1), key=cost)


def _sets(shingles: Shingler, texts: list) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    data = [(t or "").encode() for t in texts]
    for lo, hi in slabs(data):
        yield lo, *shingles(data[lo:hi])


def document_units():
    """In a task: the class keys of documents and their texts (empty sets left out)."""
    shingles = Shingler()

    def find(texts: list) -> tuple[np.ndarray, list[bytes]]:
        keys, out = [], []
        for lo, hashes, ends in _sets(shingles, texts):
            start = 0
            for i, end in enumerate(ends.tolist()):
                if end > start:
                    keys.append(class_key(hashes[start:end]))
                    out.append(texts[lo + i].encode())
                start = end
        return np.array(keys, np.int64), out

    return find


_SCAN = "doc_id bigint, n_shingles bigint, c bigint, bucket int, counts binary, lows binary, often binary"


def _scan(docs: DataFrame, buckets: int) -> DataFrame:
    """A row for each document, and rows that hold what a task has counted, by range of hash."""
    names = [x.split()[0] for x in _SCAN.split(", ")]
    kinds = [pa.int64()] * 3 + [pa.int32()] + [pa.binary()] * 3

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles, held, size = Shingler(), [], 0

        def counted() -> pa.RecordBatch:
            values, times = np.unique(np.concatenate(held), return_counts=True)
            held.clear()
            per_high = np.bincount(values >> np.uint32(16), minlength=1 << 16).astype("<u4")
            stops = np.concatenate(([0], np.cumsum(per_high.astype(np.int64))))
            rows, step = [], (1 << 16) // buckets
            for b in range(buckets):
                lo, hi = stops[b * step], stops[(b + 1) * step]
                twice = np.flatnonzero(times[lo:hi] > 1).astype("<u4")
                rows.append((None, None, None, b, per_high[b * step : (b + 1) * step].tobytes(), (values[lo:hi] & np.uint32(0xFFFF)).astype("<u2").tobytes(), twice.tobytes() + times[lo:hi][twice].astype("<u4").tobytes()))
            return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows), kinds)], names)

        for batch in small(batches):
            ids = batch.column(0)
            for lo, hashes, ends in _sets(shingles, batch.column(1).to_pylist()):
                starts = np.concatenate(([0], ends[:-1]))
                keys = [class_key(hashes[a:b]) for a, b in zip(starts, ends)]
                k = len(ends)
                yield pa.RecordBatch.from_arrays([ids.slice(lo, k), pa.array(ends - starts, pa.int64()), pa.array(keys, pa.int64()), *(pa.nulls(k, t) for t in kinds[3:])], names)
                held.append((hashes >> np.uint64(32)).astype(np.uint32))
                size += len(hashes)
                if size > COUNTED:
                    yield counted()
                    size = 0
        if held:
            yield counted()

    return docs.select("doc_id", "text").mapInArrow(run, _SCAN)


def _hot(counts: DataFrame, buckets: int) -> tuple[np.ndarray, np.ndarray, float]:
    """The most frequent 32-bit hashes, sorted, their counts, and the mean count of all."""
    step = (1 << 16) // buckets

    def merge(key, table):
        base = np.uint32(key[0].as_py() * step)
        values, times = [], []
        for c, low, often in zip(*(table.column(x).to_pylist() for x in ("counts", "lows", "often"))):
            high = np.repeat(np.arange(step, dtype=np.uint32), np.frombuffer(c, "<u4"))
            values.append((high + base << np.uint32(16)) | np.frombuffer(low, "<u2"))
            n = np.ones(len(high), np.int64)
            twice = np.frombuffer(often, "<u4").reshape(2, -1)
            n[twice[0]] = twice[1]
            times.append(n)
        values, times = np.concatenate(values), np.concatenate(times)
        order = np.argsort(values, kind="stable")
        values, times = values[order], times[order]
        first = np.flatnonzero(np.concatenate(([True], values[1:] != values[:-1]))) if len(values) else np.zeros(0, np.int64)
        total = np.add.reduceat(times, first) if len(first) else times
        hot = total >= HOT_FROM
        top = np.argsort(-total[hot], kind="stable")[:HOT]
        return pa.table({
            "h": pa.array(np.concatenate((values[first][hot][top].astype(np.int64), [-1])), pa.int64()),
            "df": pa.array(np.concatenate((total[hot][top], [total.sum()])), pa.int64()),
            "kinds": pa.array(np.concatenate((np.zeros(min(hot.sum(), HOT), np.int64), [len(first)])), pa.int64()),
        })

    found = written(counts.groupBy("bucket").applyInArrow(merge, "h bigint, df bigint, kinds bigint"), "frequent")
    total = found.where("h < 0").agg(F.sum("df"), F.sum("kinds")).first()
    rows = np.array(found.where("h >= 0").orderBy(F.desc("df"), "h").limit(HOT).select("h", "df").collect(), np.int64).reshape(-1, 2)
    rows = rows[np.argsort(rows[:, 0])]
    return rows[:, 0].astype(np.uint32), rows[:, 1], (total[0] or 0) / max(total[1] or 0, 1)


def _postings(docs: DataFrame, hot: tuple[np.ndarray, np.ndarray], light: int) -> DataFrame:
    """(h, salt, c, n, pos) of every inverted list and subset."""
    shared = docs.sparkSession.sparkContext.broadcast(hot)
    mask = np.uint64((1 << TOKEN_BITS) - 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles, (values, df) = Shingler(), shared.value
        rank = np.zeros(len(values) + 1, np.uint64)  # by frequency from 1, and 0 for all that are not hot
        rank[np.lexsort((values, df))] = np.arange(1, len(values) + 1)
        often = np.concatenate(([0], np.sort(df)))
        seen: set[int] = set()  # classes that this task has listed: copies are listed once
        for batch in small(batches):
            for _, hashes, ends in _sets(shingles, batch.column(0).to_pylist()):
                starts = np.concatenate(([0], ends[:-1]))
                sizes = ends - starts
                keys = np.array([class_key(hashes[a:b]) for a, b in zip(starts, ends)], np.int64)
                fresh = np.zeros(len(keys), bool)
                for i, key in enumerate(keys.tolist()):
                    if key not in seen:
                        fresh[i] = True
                        seen.add(key)
                if len(seen) > LISTED:
                    seen.clear()
                top = (hashes >> np.uint64(32)).astype(np.uint32)
                place = np.searchsorted(values, top)
                if len(values):
                    place[values[np.minimum(place, len(values) - 1)] != top] = len(values)
                tokens = rank[place] << np.uint64(RANK_FROM) | hashes >> np.uint64(64 - RANK_FROM)
                sort_parts(tokens, ends)
                owner = np.repeat(np.arange(len(ends)), sizes)
                pos = np.arange(len(hashes)) - starts[owner]
                wanted = pos < (sizes - (3 * sizes + 3) // 4 + 1)[owner]
                wanted &= (fresh & ((sizes > light) | (4 * sizes // 3 > light)))[owner]
                at = np.flatnonzero(wanted)
                salts = -(-often[(tokens[at] >> np.uint64(RANK_FROM)).astype(np.int64)] // LIST_ROWS)
                salt = np.where(salts > 1, (keys[owner[at]].astype(np.uint64) % np.maximum(salts, 1).astype(np.uint64)).astype(np.int64) + 1, 0)
                parts = [((mix(tokens[at]) & mask).astype(np.int64), salt, keys[owner[at]], sizes[owner[at]], pos[at])]
                for i in np.flatnonzero(fresh & (sizes > 1) & (sizes <= light)).tolist():
                    own = hashes[starts[i] : ends[i]]
                    for t, c in subset_sizes(int(sizes[i]), light):
                        tag = np.uint64(min(sizes[i], t) * 64 + max(sizes[i], t) + 1)
                        picked = np.array([own[list(x)].sum() for x in combinations(range(len(own)), c)], np.uint64)
                        h = (mix(picked * np.uint64(3) + mix(np.array([tag], np.uint64))) >> np.uint64(2)).astype(np.int64) | np.int64(1 << 61)
                        k = len(h)
                        parts.append((h, np.zeros(k, np.int64), np.full(k, keys[i]), np.full(k, sizes[i]), np.full(k, -1)))
                h, salt, c, n, p = (np.concatenate(x) for x in zip(*parts))
                yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(salt.astype(np.int32)), pa.array(c), pa.array(n.astype(np.int32)), pa.array(p.astype(np.int32))], ["h", "salt", "c", "n", "pos"])

    return docs.select("text").mapInArrow(run, "h bigint, salt int, c bigint, n int, pos int")


def join(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id) of all documents.

    Null or blank text: an empty set, linked with nothing.  Rows with equal doc_id each have a row.
    """
    small_batches(docs.sparkSession)
    return settled(docs.sparkSession, "joined", lambda: _join(docs))


def _join(docs: DataFrame) -> DataFrame:
    spark = docs.sparkSession
    buckets = min(1 << 12, 1 << (4 * partitions(spark)).bit_length())
    hot: list = []

    def signed() -> DataFrame:
        scanned = written(_scan(docs, buckets), "scanned")
        hot.extend(_hot(scanned.where("bucket is not null").select("bucket", "counts", "lows", "often"), buckets))
        return scanned.where("bucket is null").select("doc_id", "n_shingles", "c")

    signs = settled(spark, "signs", signed)
    values, df, mean_list = hot
    small = {r["n_shingles"]: r["count"] for r in signs.where(F.col("n_shingles").between(1, 64)).groupBy("n_shingles").count().collect()}
    light = boundary(small, mean_list)
    lists = multiple(_postings(docs, (values, df), light))
    classes = written(signs.where("n_shingles > 0").groupBy("c").agg(F.min("doc_id").alias("first"), F.count("*").alias("n")), "sets")
    found = linked(docs, document_units, classes.select(F.col("first").alias("doc_id"), "c"), lists)
    classes = classes.join(found.withColumnRenamed("node", "c"), "c", "left").select("c", "first", "n", F.coalesce("component", "c").alias("k"))
    classes = written(classes, "classes")
    least = written(classes.groupBy("k").agg(F.min("first").alias("component_id"), F.count("*").alias("_n")), "least")
    named = written(hub_join(classes, least, "k").select("c", "component_id", F.col("n").alias("_n")), "named")
    full = hub_join(signs.where("n_shingles > 0"), named, "c").select("doc_id", "n_shingles", "component_id")
    return full.unionByName(signs.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))


def op6_set_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of documents under links of shingle sets."""
    return join(table(spark, sf_dir, "documents"))
