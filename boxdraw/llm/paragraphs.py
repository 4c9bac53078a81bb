"""Repeated passages inside documents, by MinHash over content-defined paragraphs.

Passages that repeat begin and end anywhere, in the middle of lines too, so paragraphs are not taken from
line breaks.  Every run of ``SPAN`` shingles (five words each) is a sliding paragraph and its MinHash is
the smallest shingle hash in it; neighbours mostly share it, so each distinct minimum is noted once, with
its place (an anchor).  A paragraph reaches from one anchor to the next, and its band is made of these two
MinHashes: paragraphs of two documents collide if both are equal, whatever stands between.  SPAN is tuned for
recall: 24 equal words or more hold a whole paragraph wherever they stand, and a passage of 50 words or more
that resembles another at a Jaccard similarity of 0.75, by single words changed, put in or left out, has
24 equal words in a row somewhere and so collides at least once.

Colliding paragraphs are verified.  Those with the same shingles, known by a hash, are equal.  Around each
chain of collisions of two documents, equal or not, the texts of both (``REACH`` words more on either
side) are fetched, and the longest stretches that begin and end with a shared shingle and whose exact
Jaccard similarity is 0.75 or more are taken.  A paragraph is compared with the smallest document of its band.

What is verified stays in the document with the smallest doc_id.  In the others, paragraphs and stretches
that overlap or touch are put together, and a run of ``LEAST`` words or more is removed.  Removals are
clustered by the connected components of the documents they tie together.

Null and blank texts have no paragraphs.  One that repeats only within a document stays.  Rows without
doc_id take no part; rows with equal doc_id count as one document, so callers that want them apart give
each row an id of its own.  ``without_passages`` keeps all rows and columns, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import settled, small_batches, table, written
from .neardup import N_WORDS, Shingler, _ODD, _SPACE, alike, bloom, components, hub_join, mix, passes, slabs, small

SPAN = 10
LEAST = 30
#: Words around a unit that are compared: the rest of its run, a changed word and a run too short for a unit.
REACH = 34
#: Code points between the units of one chain, at most, and by how much their distance may change.
GAP = 320
#: Failing steps that a growing passage looks past.
LOOK = 8


class Units:
    """In a task: the paragraphs (units) of many texts at once."""

    def __init__(self, span: int = SPAN):
        self.span, self.words = span, Shingler()

    def __call__(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(text number, first word, past the last word, band, hash of all shingles) of each unit."""
        h, counts = self.words.words(texts)
        starts, w = np.cumsum(counts) - counts, self.span
        n = len(h)
        empty = np.zeros(0, np.int64)
        if not n:
            return empty, empty, empty, empty, empty
        padded = np.concatenate((h, np.zeros(N_WORDS, np.uint64)))
        rolled = mix(sum(padded[j : j + n] * _ODD[j] for j in range(N_WORDS)))
        low = np.uint64((1 << max(24, n.bit_length())) - 1)
        least = (rolled & ~low) | (low - np.arange(n, dtype=np.uint64))
        reach = 1
        while reach < w:
            step = min(reach, w - reach)
            least[: n - step] = np.minimum(least[: n - step], least[step:])
            reach += step
        at = np.arange(n) - np.repeat(starts, counts)
        full = at + w + N_WORDS - 1 <= np.repeat(counts, counts)
        anchors = (low - (least[full] & low)).astype(np.int64)
        anchors = anchors[np.concatenate(([True], anchors[1:] != anchors[:-1]))] if len(anchors) else anchors
        owner = np.repeat(np.arange(len(texts)), counts)[anchors]
        same = owner[1:] == owner[:-1]
        a, b, doc = anchors[:-1][same], anchors[1:][same], owner[:-1][same]
        sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(rolled, dtype=np.uint64)))
        band = mix(rolled[a] * _ODD[0] + rolled[b] * _ODD[1]).astype(np.int64)
        content = mix((sums[b + 1] - sums[a]) ^ mix((b - a).astype(np.uint64))).astype(np.int64)
        return doc, a - starts[doc], b + N_WORDS - starts[doc], band, content

    def spans(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(starts, stops) of all words in code points of their text, and the number of words before each text."""
        data = np.frombuffer(b" ".join([b"", *texts, b""]), np.uint8)
        space = _SPACE[data]
        edges = np.flatnonzero(space[1:] != space[:-1]) + 1
        point = np.cumsum((data & 0xC0) != 0x80) - 1
        bounds = np.cumsum([1] + [len(t) + 1 for t in texts])
        before = np.searchsorted(edges[::2], bounds)
        base = np.repeat(point[bounds[:-1]], np.diff(before))
        return point[edges[::2]] - base, point[edges[1::2]] - base, before

    def shingles(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(shingle hashes by place, number of them) of all texts one after another."""
        h, counts = self.words.words(texts)
        padded = np.concatenate((h, np.zeros(N_WORDS, np.uint64)))
        rolled = mix(sum(padded[j : j + len(h)] * _ODD[j] for j in range(N_WORDS)))
        good = np.arange(len(h)) <= np.repeat(np.cumsum(counts), counts) - N_WORDS
        return rolled[good], np.maximum(counts - N_WORDS + 1, 0)


def stretches(a: np.ndarray, b: np.ndarray, shared: np.ndarray, least: int) -> list[tuple[int, int]]:
    """(first, past the last word) of what a, as shingles by place, has in common with b."""
    edges = np.flatnonzero(np.diff(np.concatenate(([0], shared.astype(np.int8), [0]))))
    first, last = edges[::2].tolist(), (edges[1::2] - 1).tolist()
    order = np.argsort(b, kind="stable")
    held = b[order]

    def found(x: np.uint64) -> np.ndarray:
        return order[np.searchsorted(held, x) : np.searchsorted(held, x, "right")]

    out, i = [], 0
    while i < len(first):
        best, fails = None, 0
        begins = found(a[first[i]])
        for j in range(i, len(first)):
            ends, n = found(a[last[j]]), last[j] - first[i]
            at = np.searchsorted(ends, begins + n)
            pairs = [(abs(int(y - x) - n), int(x), int(y)) for k in (at - 1, at) for x, y in zip(begins, ends[np.clip(k, 0, len(ends) - 1)]) if y >= x]
            if pairs and alike(np.unique(a[first[i] : last[j] + 1]), np.unique(b[min(pairs)[1] : min(pairs)[2] + 1])):
                best, fails = j, 0
            elif (fails := fails + 1) > LOOK:
                break
        if best is not None and last[best] + N_WORDS - first[i] >= least:
            out.append((first[i], last[best] + N_WORDS))
            i = best
        i += 1
    return out


def _bytes(texts: list) -> list[bytes]:
    return [(t or "").encode() for t in texts]


def repeated_units(docs: DataFrame) -> DataFrame:
    """Units that collide with one of another document: words (first, last) and code points (start, stop), that
    document (keeper), where the unit starts there (kstart), whether both are equal, and the text around (from
    word w, points lo to hi); written."""
    small_batches(docs.sparkSession)

    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        units = Units()
        for batch in small(batches):
            texts, ids = _bytes(batch.column(1).to_pylist()), np.array(batch.column(0).to_pylist(), object)
            for lo, hi in slabs(texts):
                doc, first, _, key, content = units(texts[lo:hi])
                start, _, before = units.spans(texts[lo:hi])
                order = np.lexsort((first, key, doc))  # a band's first place in each text
                order = order[np.concatenate(([True], (key[order][1:] != key[order][:-1]) | (doc[order][1:] != doc[order][:-1])))] if len(order) else order
                doc, first, key, content = doc[order], first[order], key[order], content[order]
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(ids[lo:hi][doc], pa.int64()), pa.array(start[before[doc] + first].astype(np.int32)), pa.array(content)], ["k", "doc_id", "start", "content"])

    rows = docs.where("doc_id is not null").select("doc_id", "text")
    least = [F.min_by(c, "doc_id").alias(f"k{c}") for c in ("start", "content")]
    seen = rows.mapInArrow(keys, "k bigint, doc_id bigint, start int, content bigint").groupBy("k").agg(F.min("doc_id").alias("keeper"), F.max("doc_id").alias("other"), *least, F.count("*").alias("_n"))
    seen = written(seen.where("keeper <> other").drop("other"), "repeated")
    held = docs.sparkSession.sparkContext.broadcast(bloom(seen, "k"))
    names = ["first", "last", "start", "stop", "w", "lo", "hi"]

    def places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        units = Units()
        for batch in small(batches):
            ids, texts = np.array(batch.column(0).to_pylist(), object), _bytes(batch.column(1).to_pylist())
            for lo, hi in slabs(texts):
                doc, first, last, key, content = units(texts[lo:hi])
                hit = passes(held.value, key) if len(key) else np.zeros(0, bool)
                doc, first, last, key, content = doc[hit], first[hit], last[hit], key[hit], content[hit]
                start, stop, before = units.spans(texts[lo:hi])
                base, words = before[doc], before[doc + 1] - before[doc]
                w, to = np.maximum(first - REACH, 0), np.minimum(last + REACH, words)
                found = (first, last, start[base + first], stop[base + last - 1], w, start[base + w], stop[base + to - 1])
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(ids[lo:hi][doc], pa.int64()), pa.array(content), *(pa.array(x.astype(np.int32)) for x in found)], ["k", "doc_id", "content", *names])

    found = written(rows.mapInArrow(places, "k bigint, doc_id bigint, content bigint, " + ", ".join(f"{x} int" for x in names)), "places")
    found = hub_join(found, seen, "k").where("doc_id <> keeper").withColumn("equal", F.col("content") == F.col("kcontent"))
    return written(found.drop("k", "content", "kcontent"), "units")


def near_stretches(docs: DataFrame, units: DataFrame, least: int) -> DataFrame:
    """(doc_id, first, last, start, stop, keeper): stretches around colliding units, verified by exact Jaccard."""
    order = Window.partitionBy("doc_id", "keeper").orderBy("start", "stop", "kstart")
    shift = F.col("start") - F.col("kstart")
    new = (F.col("start") - F.lag("stop").over(order) > GAP) | (F.abs(shift - F.lag(shift).over(order)) > GAP)
    chains = units.withColumn("new", F.coalesce(new, F.lit(False)).cast("int")).withColumn("chain", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    least_of = {x: F.min(x).alias(x) for x in ("w", "lo", "start", "kstart")}
    chains = chains.groupBy("doc_id", "keeper", "chain").agg(*least_of.values(), F.max("hi").alias("hi"), F.max("stop").alias("stop"), F.max(F.col("kstart") + F.col("stop") - F.col("start")).alias("kstop"))
    klo = F.greatest(F.lit(0), F.col("kstart") - F.col("start") + F.col("lo") - 64)
    chains = chains.select("doc_id", "w", "lo", "hi", "keeper", klo.alias("klo"), (F.col("kstop") - F.col("stop") + F.col("hi") + 64).alias("khi"))
    chains = written(chains, "chains")
    asked = chains.select("doc_id", "lo", "hi").union(chains.select("keeper", "klo", "khi")).distinct()
    parts = written(asked.join(docs.select("doc_id", "text"), "doc_id").select("doc_id", "lo", "hi", F.expr("substring(text, lo + 1, hi - lo)").alias("part")), "parts")
    both = chains.join(parts, ["doc_id", "lo", "hi"]).join(parts.toDF("keeper", "klo", "khi", "kpart"), ["keeper", "klo", "khi"])

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        units = Units()
        for batch in small(batches):
            a, b = (_bytes(batch.column(i).to_pylist()) for i in (4, 5))
            rows = []
            ids, keepers, words, points = (batch.column(i).to_pylist() for i in range(4))
            for lo, hi in slabs([x + y for x, y in zip(a, b)]):
                (ha, na), (hb, nb) = units.shingles(a[lo:hi]), units.shingles(b[lo:hi])
                tags = mix(np.arange(1, hi - lo + 1, dtype=np.uint64) * _ODD[0])
                shared = np.isin(ha ^ np.repeat(tags, na), hb ^ np.repeat(tags, nb))
                start, stop, before = units.spans(a[lo:hi])
                ends_a, ends_b = np.cumsum(na), np.cumsum(nb)
                for i in np.flatnonzero(np.bincount(np.repeat(np.arange(hi - lo), na), shared, hi - lo) > 0).tolist():
                    own = slice(ends_a[i] - na[i], ends_a[i])
                    for x, y in stretches(ha[own], hb[ends_b[i] - nb[i] : ends_b[i]], shared[own], least):
                        rows.append((ids[lo + i], words[lo + i] + x, words[lo + i] + y, points[lo + i] + int(start[before[i] + x]), points[lo + i] + int(stop[before[i] + y - 1]), keepers[lo + i]))
            kinds = [pa.int64(), *[pa.int32()] * 4, pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], ["doc_id", "first", "last", "start", "stop", "keeper"])

    return both.select("doc_id", "keeper", "w", "lo", "part", "kpart").mapInArrow(judge, "doc_id bigint, first int, last int, start int, stop int, keeper bigint")


def passages(docs: DataFrame, least: int = LEAST) -> DataFrame:
    """(doc_id, start, stop, n_words, kept_in): passages to remove; kept_in lists the documents that keep parts."""
    return settled(docs.sparkSession, "passages", lambda: _passages(docs, least))


def _passages(docs: DataFrame, least: int) -> DataFrame:
    units = repeated_units(docs)
    units = units.where("equal").select("doc_id", "first", "last", "start", "stop", "keeper").union(near_stretches(docs, units, least))
    units = written(units.withColumns({x: F.col(x).cast("bigint") for x in ("first", "last", "start", "stop")}), "stretches")
    order = Window.partitionBy("doc_id").orderBy("first", "last")
    new = (F.coalesce(F.max("last").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(-1)) < F.col("first")).cast("int")
    runs = units.withColumn("new", new).withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    runs = runs.groupBy("doc_id", "run").agg(F.min("start").alias("start"), F.max("stop").alias("stop"), (F.max("last") - F.min("first")).alias("n_words"), F.array_sort(F.collect_set("keeper")).alias("kept_in"))
    return runs.where(F.col("n_words") >= least).drop("run")


def clustered(found: DataFrame) -> DataFrame:
    """Adds component_id: the smallest doc_id among the documents that passages tie together."""
    edges = found.select(F.col("doc_id").alias("a"), F.explode("kept_in").alias("b")).distinct()
    return found.join(components(edges).select(F.col("node").alias("doc_id"), F.col("component").alias("component_id")), "doc_id")


def without_passages(docs: DataFrame, least: int = LEAST) -> DataFrame:
    """docs with the passages cut out of the texts; n_chars follows.  All rows stay."""
    spans = passages(docs, least).groupBy(F.col("doc_id").alias("_id")).agg(F.array_sort(F.collect_list(F.struct("start", "stop"))).alias("_cuts"))
    # the texts are the rows' own, so both sides hold the columns of docs as one struct and no name clashes
    rows = docs.select(F.col("doc_id").alias("_id"), F.struct(*docs.columns).alias("_row")).join(spans, "_id", "left")
    text = F.col("_row")["text"]
    cut = F.aggregate(
        "_cuts", F.struct(F.lit("").alias("text"), F.lit(0).cast("bigint").alias("at")),
        lambda acc, x: F.struct(F.concat(acc["text"], F.substring(text, (acc["at"] + 1).cast("int"), (x["start"] - acc["at"]).cast("int"))).alias("text"), x["stop"].alias("at")),
        lambda acc: F.concat(acc["text"], F.substring(text, (acc["at"] + 1).cast("int"), F.char_length(text))),
    )
    hit = F.col("_cuts").isNotNull()
    new = {"text": F.when(hit, F.col("_cut")).otherwise(text)}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(hit, F.char_length("_cut").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("_row")["n_chars"])
    rows = rows.withColumn("_cut", F.when(hit, cut))
    return rows.select(*(new.get(c, F.col("_row")[c]).alias(c) for c in docs.columns))


def op10_paragraphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A row for each passage that is removed from a document, with the documents that keep it."""
    return clustered(passages(table(spark, sf_dir, "documents"))).select("doc_id", "start", "stop", "n_words", "kept_in", "component_id")
