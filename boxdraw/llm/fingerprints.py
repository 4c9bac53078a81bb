"""Document fingerprints by winnowing over code points, in DataFrame functions alone.

Every run of ``k`` code points is hashed; in every window of ``w`` consecutive hashes the smallest is kept,
the rightmost among equals, with its position (number of its first code point, from 0).  Two texts that
share ``k + w - 1`` or more code points in a row therefore share a kept hash, wherever they stand.  A text
with fewer than ``k`` code points has one hash, of all of them; with fewer than ``w`` hashes there is one
window; a null or empty text has no fingerprint.

The runs roll along the text in one pass of a pattern and each is hashed by itself: making each hash from
the one before needs a running value, which Spark's array functions lack, and making it from those of its
two halves costs more (README).  Inside a chunk of ``CHUNK`` code points a hash is one BIGINT, 47 bits above
16 bits of complemented position, so the smallest number is the smallest hash and, among ties, the
rightmost.  A long text goes chunk by chunk, each with as much of its neighbours as its windows reach into,
so memory for hashes does not follow the length of a text.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import partitions, plain_text, table

K = 16
W = 16
CHUNK = 1 << 15
_LOW = (1 << 16) - 1
_HIGH = ((1 << 63) - 1) & ~_LOW
_MAX = (1 << 63) - 1


def _bound(value: Column, use: Callable[[Column], Column]) -> Column:
    """use(value), with value computed once."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _least(values: Column, w: int) -> Column:
    """The least of each w neighbours, by doubling."""

    def beside(step: int) -> Callable[[Column], Column]:
        return lambda v: F.zip_with(v, F.slice(v, F.lit(step + 1), F.size(v)), lambda a, b: F.least(a, b))

    span = 1
    while span < w:
        step = min(span, w - span)
        values = _bound(values, beside(step))
        span += step
    # the last windows are not whole
    return _bound(values, lambda v: F.slice(v, F.lit(1), F.size(v) - (w - 1)))


def _kept(piece: Column, k: int, w: int) -> Column:
    """Kept numbers of one piece of text, in order of position."""
    every = F.regexp_extract_all(piece, F.lit(rf"(?s)(?=(.{{{k}}}))."), 1)
    number = lambda gram, i: F.xxhash64(gram).bitwiseAND(F.lit(_HIGH)).bitwiseOR((F.lit(_LOW) - i).cast("bigint"))
    grams = F.transform(F.when(F.char_length(piece) < k, F.array(piece)).otherwise(every), number)
    return F.array_distinct(_bound(grams, lambda g: F.when(F.size(g) <= w, F.array(F.array_min(g))).otherwise(_least(g, w))))


def _at(kept: Column) -> Column:
    return F.lit(_LOW) - kept.bitwiseAND(F.lit(_LOW))


def _placed(kept: Column, base: Column) -> Column:
    """Kept numbers as structs (hash, pos), positions counted on from base."""
    return F.transform(kept, lambda x: F.struct(F.shiftright(x, 16).alias("hash"), (_at(x) + base).alias("pos")))


def winnow(text: Column, k: int = K, w: int = W) -> Column:
    """The kept hashes of a text that is not null, in order of position, as ARRAY<STRUCT<hash BIGINT, pos BIGINT>>."""
    before, after = w - 1, k + w - 2

    def one(chunks: Column) -> Column:
        def kept(c: Column, i: Column) -> Column:
            left = F.when(i > 0, F.right(F.element_at(chunks, F.greatest(i, F.lit(1))), F.lit(before))).otherwise("")
            right = F.coalesce(F.substring(F.get(chunks, i + 1), 1, after), F.lit(""))
            skip = F.when(i > 0, F.lit(before)).otherwise(0)
            found = _bound(F.concat(left, c, right), lambda p: _kept(p, k, w))
            own = _bound(skip, lambda s: F.filter(found, lambda x: _at(x).between(s, s + (CHUNK - 1))))
            return _placed(own, i.cast("bigint") * CHUNK - skip)

        return F.flatten(F.transform(chunks, kept))

    short = _placed(_bound(text, lambda t: _kept(t, k, w)), F.lit(0).cast("bigint"))
    nothing = F.array().cast("array<struct<hash:bigint,pos:bigint>>")
    long = _bound(F.regexp_extract_all(text, F.lit(rf"(?s).{{1,{CHUNK}}}"), 0), one)
    return F.when(text == "", nothing).when(F.char_length(text) <= CHUNK, short).otherwise(long)


def winnow_spliced(kept: Column, text: Column, cut: Column, tail: Column, k: int = K, w: int = W) -> Column:
    """Kept hashes of the first cut code points of text followed by tail, from the kept hashes of text.

    Windows that end before the cut are those of text; only what may differ is hashed again.
    """
    same = cut - (k + w - 2)  # the number of first positions that only windows before the cut choose
    begin = same - (w - 1)
    again = winnow(F.concat(F.substring(text, begin + 1, cut - begin), tail), k, w)
    rest = F.transform(F.filter(again, lambda x: x["pos"] >= w - 1), lambda x: F.struct(x["hash"].alias("hash"), (x["pos"] + begin).alias("pos")))
    both = F.concat(F.filter(kept, lambda x: x["pos"] < same), rest)
    return F.when(begin > 0, both).otherwise(winnow(F.concat(F.substring(text, F.lit(1), cut), tail), k, w))


def as_string(kept: Column) -> Column:
    """hash@position, hashes in hexadecimal, in order of position, joined by commas."""
    return F.array_join(F.transform(kept, lambda x: F.concat(F.hex(x["hash"]), F.lit("@"), x["pos"].cast("string"))), ",")


def likeness(a: Column, b: Column) -> Column:
    """Jaccard similarity of two sets of hashes; 1 if both are empty."""
    both = F.size(F.array_intersect(a, b))
    either = F.size(a) + F.size(b) - both
    return F.when(either == 0, F.lit(1.0)).otherwise(both / either)


def fingerprints(docs: DataFrame, k: int = K, w: int = W) -> DataFrame:
    """(doc_id, text, n_chars, kept) from (doc_id, text); null text counts as empty."""
    rows = docs.select("doc_id", plain_text().alias("text")).withColumn("n_chars", F.char_length("text").cast("bigint"))
    return rows.withColumn("kept", winnow(F.col("text"), k, w))


def _cuts(ids: DataFrame, buckets: int) -> list[int]:
    """Increasing bounds that deal the ids into about equal buckets; their number is the bound on size."""
    shares = [i / buckets for i in range(1, buckets)]
    found = ids.agg(F.percentile_approx("key", F.array(*map(F.lit, shares)), F.lit(8 * buckets)).alias("q")).first()["q"]
    return sorted(set(found or []))


def with_next(df: DataFrame, order: str, carry: list[str], tie: list[str], prepare: Callable[[DataFrame], DataFrame] = lambda x: x) -> DataFrame:
    """Adds struct ``_next`` with the carried columns of the following row by ``order``; the last gets the first.

    Rows are dealt by ranges of the order column into buckets of about equal size; the first row of
    each bucket also goes, as a guard, to the end of the bucket before it.  So one shuffle is enough
    and no task sees more than a bucket.  Null comes last; equal keys follow ``tie``.  prepare adds columns
    to the rows after the shuffle, so that they need not travel.  Rows of equal keys share a bucket.
    """
    spark = df.sparkSession
    key = F.coalesce(F.col(order).cast("bigint"), F.lit(_MAX))
    ids = df.select(key.alias("key"))
    buckets = max(64, min(4096, 8 * partitions(spark)))
    cuts = _cuts(ids, buckets)
    steps = [1 << i for i in reversed(range(len(cuts).bit_length()))]
    padded = F.lit(cuts + [_MAX] * ((1 << len(steps)) - 1 - len(cuts))) if cuts else None
    room = len(cuts)

    def bucket(x: Column) -> Column:
        if not cuts:
            return F.lit(0)
        lower = F.aggregate(F.lit(steps), F.lit(0), lambda at, step: F.when(F.element_at(padded, at + step) <= x, at + step).otherwise(at))
        return F.least(lower, F.lit(room))

    firsts = dict(ids.groupBy(bucket(F.col("key")).alias("b")).agg(F.min("key")).collect())
    if not firsts:
        return prepare(df).withColumn("_next", F.struct(*carry))
    held = sorted(firsts)
    before = {b: held[i - 1] for i, b in enumerate(held)}
    first_of = F.lit([firsts.get(b, _MAX) for b in range(room + 1)]).cast("array<bigint>")
    last_of = F.lit([before.get(b, 0) for b in range(room + 1)])
    at = lambda b, guard: F.struct(b.cast("int").alias("b"), F.lit(guard).alias("guard"))
    first = F.col("_key") == F.element_at(first_of, F.col("_b") + 1)
    places = F.when(first, F.array(at(F.col("_b"), 0), at(F.element_at(last_of, F.col("_b") + 1), 1))).otherwise(F.array(at(F.col("_b"), 0)))
    dealt = df.withColumns({"_key": key, "_b": bucket(key)}).withColumn("_at", F.explode(places)).withColumns({"_b": F.col("_at.b"), "_guard": F.col("_at.guard")}).drop("_at")
    rows = prepare(dealt.repartition("_b").sortWithinPartitions("_b", "_guard", "_key", *tie))
    follows = Window.partitionBy("_b").orderBy("_guard", "_key", *tie)
    return rows.withColumn("_next", F.struct(*(F.lead(c).over(follows).alias(c) for c in carry))).where("_guard = 0").drop("_key", "_b", "_guard")


def op1_winnow(spark: SparkSession, sf_dir: str, k: int = K, w: int = W) -> DataFrame:
    """Fingerprints of all documents, and their likeness to an edited text and to the next document."""
    hashes = lambda c: F.array_distinct(F.transform(c, lambda x: x["hash"]))
    docs = table(spark, sf_dir, "documents").select("doc_id", plain_text().alias("text"))
    docs = docs.withColumn("_same", F.xxhash64("text"))
    df = with_next(docs, "doc_id", ["text", "hashes"], ["_same", "text"], lambda x: x.withColumn("kept", winnow(F.col("text"), k, w)).withColumn("hashes", hashes("kept")))
    df = df.withColumn("n_chars", F.char_length("text"))
    tail = F.floor(F.col("n_chars") / 4).cast("int")
    df = df.withColumns({"cut": F.col("n_chars") - tail, "tail": F.substring(F.col("_next.text"), F.lit(1), tail)})
    df = df.withColumn("edited_kept", winnow_spliced(F.col("kept"), F.col("text"), F.col("cut"), F.col("tail"), k, w))
    edited = F.concat(F.substring("text", F.lit(1), F.col("cut")), F.col("tail"))
    return df.select(
        "doc_id", F.col("n_chars").cast("bigint").alias("n_chars"), F.sha2(F.encode(edited, "UTF-8"), 256).alias("edited_sha256"),
        as_string(F.col("kept")).alias("fingerprint"), as_string(F.col("edited_kept")).alias("edited_fingerprint"),
        likeness(F.col("hashes"), hashes("edited_kept")).alias("near_edited"), likeness(F.col("hashes"), F.col("_next.hashes")).alias("near_next"),
    )
