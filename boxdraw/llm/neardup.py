"""Parts that the similarity join and the paragraph operator share: word shingles as numbers, links from
lists of colliding units, their verification, and connected components.

Units (documents or paragraphs) with the same set of shingles form one class, known by a 64-bit key;
only classes are compared.  A list (an inverted list, or a band) holds the classes that share something.
Each list first links all its members to one leader.  Once these links are verified and components are
known, only pairs of a list that lie in different components still matter, and those are all verified.
So two classes that share a list and are alike end in one component, while a list of many alike classes
costs one link for each of them.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import settled, written

N_WORDS = 5
BLOOM_BITS_MOST = 1 << 27
#: Keys that a join of a hot key broadcasts, at most, and the fewest rows of such a key.
HUBS = 10_000
HUB_FROM = 512


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser; wraps around."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


#: Odd factors without a pattern: places of a word in a shingle must not add up alike.
_ODD = mix(np.arange(1, 33, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


#: Bytes between words, and a number for every other byte.
_SPACE = np.isin(np.arange(256), (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D))
_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03))
_BASE = 0x9E3779B97F4A7C15 | 3
_BLANKS = b" \t\n\x0b\x0c\r"
#: Bytes that are looked at together; a single word of more is taken whole.
PART = 1 << 19


class Shingler:
    """Sets of hashed shingles of many texts at once.

    Word hashes are differences of one running sum over all bytes, so no word becomes a Python object.
    """

    def __init__(self, n: int = N_WORDS):
        self.n = n
        self.powers = self.inverse = np.ones(1, np.uint64)

    def words(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(hashes of all words, A-Z lower-cased, one text after another; number of words of each text)."""
        data = b" ".join([b"", *texts, b""]).lower()
        hashes, starts, lo = [], [], 0
        while lo < len(data) - 1:  # parts end where a word does, so what is held beside the bytes has a bound
            hi = min(len(data), lo + PART)
            while hi < len(data) and data[hi - 1] not in _BLANKS:
                hi = min(len(data), hi + PART // 16)
                cut = max(data.rfind(c, lo + 1, hi) for c in _BLANKS)
                if cut > lo:
                    hi = cut + 1
            h, first = self._words(np.frombuffer(data, np.uint8, hi - lo, lo))
            hashes.append(h)
            starts.append(first + lo)
            lo = hi - 1  # a blank, or the end
        first = np.concatenate(starts) if starts else np.zeros(0, np.int64)
        bounds = np.cumsum([1] + [len(t) + 1 for t in texts])
        return np.concatenate(hashes) if hashes else np.zeros(0, np.uint64), np.diff(np.searchsorted(first, bounds)).astype(np.int64)

    def _words(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(hashes, places) of the words of bytes that begin and end with a blank."""
        if len(data) > len(self.powers):
            self.powers, self.inverse = (np.cumprod(np.concatenate((np.ones(1, np.uint64), np.full(len(data), x & (1 << 64) - 1, np.uint64)))) for x in (_BASE, pow(_BASE, -1, 1 << 64)))
        space = _SPACE[data]
        edges = np.flatnonzero(space[1:] != space[:-1]) + 1
        first, last = edges[::2], edges[1::2]
        sums = _BYTE[data]
        sums *= self.powers[: len(data)]
        np.cumsum(sums, out=sums)
        return mix((sums[last - 1] - sums[first - 1]) * self.inverse[first] ^ mix((last - first).astype(np.uint64))), first

    def __call__(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(hashes, ends): sorted distinct hashes of all texts one after another, and where each text's end."""
        h, counts = self.words(texts)
        n = self.n
        if len(h):
            padded = np.concatenate((h, np.zeros(n, np.uint64)))
            rolled = mix(sum(padded[j : j + len(h)] * _ODD[j] for j in range(n)))
        else:
            rolled = h
        ends = np.cumsum(counts)
        good = np.arange(len(h)) <= np.repeat(ends, counts) - n
        for i in np.flatnonzero((counts > 0) & (counts < n)).tolist():
            first = ends[i] - counts[i]
            own = h[first : ends[i]]
            rolled[first] = mix(np.sum(own * _ODD[16 : 16 + len(own)], dtype=np.uint64, keepdims=True) ^ _ODD[len(own)])[0]
            good[first] = True
        hashes, sizes = rolled[good], np.where(counts < n, np.minimum(counts, 1), counts - n + 1)
        sort_parts(hashes, np.cumsum(sizes))
        owner = np.repeat(np.arange(len(texts)), sizes)
        first = np.ones(len(hashes), bool)
        first[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
        return hashes[first], np.cumsum(np.bincount(owner[first], minlength=len(texts)))


def sort_parts(values: np.ndarray, ends: np.ndarray) -> None:
    """Sorts each part of values in place."""
    start = 0
    for end in ends.tolist():
        values[start:end].sort()
        start = end


def class_key(hashes: np.ndarray) -> int:
    """Key of a set, its size included."""
    return int.from_bytes(hashlib.blake2b(hashes.tobytes(), digest_size=8).digest(), "little", signed=True)


def small(batches: Iterator[pa.RecordBatch], rows: int = 1024) -> Iterator[pa.RecordBatch]:
    """The batches in parts of at most rows, so that few texts are Python objects at a time."""
    for batch in batches:
        for lo in range(0, batch.num_rows, rows):
            yield batch.slice(lo, rows)


def slabs(texts: list[bytes], most: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Bounds of runs of texts of about most bytes."""
    lo = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= most:
            yield lo, i + 1
            lo, size = i + 1, 0
    if lo < len(texts):
        yield lo, len(texts)


def alike(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether the Jaccard similarity of two sorted sets is 0.75 or more, in integers."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= 75 * (len(a) + len(b) - both)


def sizes_allow(a: Column, b: Column) -> Column:
    return F.least(a, b) * 4 >= F.greatest(a, b) * 3


def bloom(ids: DataFrame, column: str) -> tuple[np.ndarray, int]:
    """A Bloom filter of 64-bit keys whose size has a fixed bound: past it, more keys pass than need to."""
    n = ids.count()
    bits = 1 << min(BLOOM_BITS_MOST.bit_length() - 1, max(16, (16 * max(n, 1)).bit_length()))
    segment = 1 << 19

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = np.zeros(bits // 8, np.uint8)
        for batch in batches:
            for place in _places(batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64), bits):
                np.bitwise_or.at(own, place >> np.uint64(3), (np.uint8(1) << (place & np.uint64(7)).astype(np.uint8)))
        parts = own.reshape(-1, min(len(own), segment // 8))
        used = np.flatnonzero(parts.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int64()), pa.array([parts[i].tobytes() for i in used], pa.binary())], ["s", "b"])

    def join(key, table):
        got = np.bitwise_or.reduce([np.frombuffer(x, np.uint8) for x in table.column("b").to_pylist()])
        return pa.table({"s": pa.array([key[0].as_py()], pa.int64()), "b": pa.array([got.tobytes()], pa.binary())})

    out = np.zeros(bits // 8, np.uint8)
    for s, b in ids.select(column).mapInArrow(fill, "s bigint, b binary").groupBy("s").applyInArrow(join, "s bigint, b binary").collect():
        out[s * len(b) : (s + 1) * len(b)] = np.frombuffer(b, np.uint8)
    return out, bits


def _places(keys: np.ndarray, bits: int) -> list[np.ndarray]:
    x = mix(keys.astype(np.uint64))
    return [(x >> np.uint64(20 * i)) * np.uint64(2 * i + 1) & np.uint64(bits - 1) for i in range(3)]


def passes(filter_bits: tuple[np.ndarray, int], keys: np.ndarray) -> np.ndarray:
    table, bits = filter_bits
    ok = np.ones(len(keys), bool)
    for place in _places(keys, bits):
        ok &= (table[place >> np.uint64(3)] >> (place & np.uint64(7)).astype(np.uint8) & 1).astype(bool)
    return ok


Units = Callable[[list], tuple[np.ndarray, list[bytes]]]


def verified(docs: DataFrame, units: Callable[[], Units], signs: DataFrame, pairs: DataFrame) -> DataFrame:
    """Pairs (a, b) of class keys whose shingle sets are alike.

    signs is (doc_id, c) with one document of each class; only those of classes in a pair are looked at,
    and their texts travel compressed.  units() gives, in a task, a function from texts to (class keys,
    unit texts).
    """
    import zstandard

    spark = docs.sparkSession
    needed = pairs.select(F.col("a").alias("c")).union(pairs.select(F.col("b").alias("c"))).distinct()
    needed = written(signs.join(needed, "c").select("c", "doc_id"), "needed")
    held = spark.sparkContext.broadcast(bloom(needed.where("doc_id is not null"), "doc_id"))

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find, press = units(), zstandard.ZstdCompressor(level=1)
        for batch in small(batches):
            ids = batch.column(0)
            known = ids.is_valid().to_numpy(zero_copy_only=False)
            wanted = passes(held.value, ids.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)) | ~known
            keys, texts = find(batch.column(1).filter(pa.array(wanted)).to_pylist())
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array([press.compress(t) for t in texts], pa.binary())], ["c", "z"])

    texts = docs.select("doc_id", "text").mapInArrow(pick, "c bigint, z binary")
    texts = written(texts.join(needed.select("c"), "c", "left_semi").groupBy("c").agg(F.first("z").alias("z")), "texts")
    left = pairs.join(texts.select(F.col("c").alias("a"), F.col("z").alias("za")), "a")
    both = left.join(texts.select(F.col("c").alias("b"), F.col("z").alias("zb")), "b").select("a", "b", "za", "zb")

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles, press = Shingler(), zstandard.ZstdDecompressor()
        kept: dict[int, np.ndarray] = {}
        for batch in small(batches, 256):
            a, b, za, zb = (x.to_pylist() for x in batch.columns)
            texts = dict(zip(a, za)) | dict(zip(b, zb))
            kept = {c: kept[c] for c in texts if c in kept}
            new = [c for c in texts if c not in kept]
            for lo, hi in slabs([texts[c] for c in new]):
                hashes, ends = shingles([press.decompress(texts[c]) for c in new[lo:hi]])
                kept.update(zip(new[lo:hi], np.split(hashes, ends[:-1])))
            rows = [(x, y) for x, y in zip(a, b) if alike(kept[x], kept[y])]
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in rows], pa.int64()), pa.array([y for _, y in rows], pa.int64())], ["a", "b"])

    return both.mapInArrow(judge, "a bigint, b bigint")


def hub_join(rows: DataFrame, facts: DataFrame, key: str) -> DataFrame:
    """rows joined with facts, which has one row a key and the number _n of rows that hold it.

    Keys with more than a ``HUBS``-th of all rows are at most HUBS, so they are broadcast and their rows stay
    where they are; the others are dealt by key.
    """
    total = facts.agg(F.sum("_n")).first()[0] or 0
    many = F.col("_n") > max(HUB_FROM, total // HUBS)
    hubs = F.broadcast(facts.where(many).drop("_n"))
    rest = rows.join(hubs.select(key), key, "left_anti").join(facts.where(~many).drop("_n"), key)
    return rows.join(hubs, key).unionByName(rest)


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the smallest node reachable, for every node of an edge (a, b).

    Each round sends a node's larger neighbours to its smallest one, then its smaller ones too, until
    every node hangs on the smallest of its component.  Nodes with many neighbours are looked up by
    broadcast, so no task holds all of them.
    """

    def minima(e: DataFrame) -> DataFrame:
        return written(e.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("_n")), "minima")

    e = written(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    state = None
    while True:
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = minima(both).select("u", F.least("u", "m").alias("m"), "_n")
        large = written(hub_join(both, least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), "large")
        small = hub_join(large, minima(large), "u")
        near = small.select(F.col("v").alias("u"), F.col("m").alias("v")).union(small.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        e = written(near, "edges")
        now = tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first())
        if now == state:
            return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(e.select(F.col("v"), F.col("v")).distinct()).groupBy("node").agg(F.min("component").alias("component"))
        state = now


def linked(docs: DataFrame, units: Callable[[], Units], signs: DataFrame, lists: DataFrame) -> DataFrame:
    """(node, component) of the classes that lists (h, salt, c, n, pos, lo) bring together and that are alike.

    A class without a link has no row.  lists is a written table; n is the size of the class, pos the
    place of h in its order (-1: unknown) and lo the leader of the part (h, salt).  Long lists come in
    parts with salts from 1; the leaders of the parts are linked with each other.  Before all pairs of
    different components are tried, members of a part that stand next to each other in a shuffled order
    are: in a large group of near copies this leaves few outside the main component.
    """
    spark = docs.sparkSession
    size = lists.groupBy("c").agg(F.min("n").alias("n"))
    stars = lists.where("c <> lo").select(F.col("c").alias("a"), F.col("lo").alias("b"), "n")
    parts = lists.where("salt > 0 and c = lo").select("h", "c", "n")  # one row for a part, so few
    chief = parts.groupBy("h").agg(F.min("c").alias("b"))
    stars = stars.unionByName(parts.join(chief, "h").where("c <> b").select(F.col("c").alias("a"), "b", "n"))
    stars = stars.groupBy("a", "b").agg(F.min("n").alias("n")).join(size.select(F.col("c").alias("b"), F.col("n").alias("n2")), "b").where(sizes_allow(F.col("n"), F.col("n2")))
    tried = written(stars.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "tried")
    edges = settled(spark, "links", lambda: verified(docs, units, signs, tried))
    found = written(components(edges), "components")

    def unsettled() -> DataFrame:
        placed = lists.join(found.withColumnRenamed("node", "c"), "c", "left").select("h", "salt", "c", "n", "pos", F.coalesce("component", "c").alias("k"))
        part = Window.partitionBy("h", "salt")
        placed = written(placed.withColumns({"lo": F.min("k").over(part), "hi": F.max("k").over(part)}).where("lo <> hi or salt > 0"), "open")
        hot = placed.where("salt > 0").groupBy("h").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).where("lo <> hi")
        long = placed.where("salt > 0").join(F.broadcast(hot.select("h")), "h", "left_semi")  # at most one h for each LIST_ROWS rows
        return placed.where("salt = 0").unionByName(long).drop("lo", "hi")

    rest = unsettled()
    shuffled = Window.partitionBy("h", "salt").orderBy(F.xxhash64("c", F.lit("next")))
    beside = rest.withColumns({f"{x}{i}": F.lag(x, i).over(shuffled) for i in (1, 2) for x in ("c", "n", "k")})
    other = F.explode(F.array(*[F.struct(F.col(f"c{i}").alias("b"), F.col(f"n{i}").alias("n2"), F.col(f"k{i}").alias("k2")) for i in (1, 2)]))
    pairs = beside.select("c", "n", "k", other.alias("o")).select("c", "n", "k", "o.*").where("b is not null and k <> k2").where(sizes_allow(F.col("n"), F.col("n2")))
    pairs = pairs.select(F.least("c", "b").alias("a"), F.greatest("c", "b").alias("b")).distinct().join(tried, ["a", "b"], "left_anti")
    pairs = written(pairs, "tried")
    if not pairs.isEmpty():
        edges = edges.union(settled(spark, "links", lambda: verified(docs, units, signs, pairs)))
        tried = tried.union(pairs)
        found = written(components(edges), "components")
        rest = unsettled()
    other = rest.select("h", F.col("c").alias("b"), F.col("n").alias("n2"), F.col("pos").alias("pos2"), F.col("k").alias("k2"))
    least = F.ceil((F.col("n") + F.col("n2")) * 3 / 7)
    may = F.when((F.col("pos") >= 0) & (F.col("pos2") >= 0), F.least(F.col("n") - F.col("pos"), F.col("n2") - F.col("pos2")) >= least).otherwise(True)
    cross = rest.join(other, "h").where(F.col("c") < F.col("b")).where(F.col("k") != F.col("k2")).where(sizes_allow(F.col("n"), F.col("n2")) & may)
    cross = written(cross.select(F.col("c").alias("a"), "b").distinct().join(tried, ["a", "b"], "left_anti"), "tried")
    if cross.isEmpty():
        return found
    last = settled(spark, "links", lambda: verified(docs, units, signs, cross))
    return found if last.isEmpty() else components(edges.union(last))


def multiple(rows: DataFrame) -> DataFrame:
    """Rows (h, salt, c, n, pos, lo) of lists that hold two classes or more, with the leader of the part; written."""
    same = Window.partitionBy("h", "salt")
    kept = rows.withColumns({"lo": F.min("c").over(same), "hi": F.max("c").over(same)}).where("lo <> hi or salt > 0")
    return written(kept.select("h", "salt", "c", "n", "pos", "lo").distinct(), "lists")
