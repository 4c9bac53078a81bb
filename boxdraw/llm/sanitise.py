"""Personal data: fixed patterns, secrets, and terms that give a protected entity away.

Base spans are e-mail addresses, IP addresses, card numbers and phone numbers.  Secrets are what stands after
a word such as password or token (six points or more, not letters alone), and runs of 20 or more letters and
digits that change between both at least five times and whose characters carry ``SECRET_BITS`` or more (length
times entropy).  Each distinct value is a protected entity.

Terms (all words, that is runs of letters, digits and underscores, whatever their case and length) anywhere in a
document with an entity may reveal it.  Over the whole corpus, with N documents, n(t) that hold
term t, n(e) that hold entity e and n(t,e) that hold both, the disclosure of e by t is the pointwise mutual
information  log(N n(t,e) / (n(t) n(e)))  and e's own information is  log(N / n(e)).  One joint document is
no estimate: n(t,e) must be ``SUPPORT`` or more.  A term whose disclosure reaches the information of e (it
stands only with e) is removed, and one that reaches ``THRESHOLD`` of it is generalised to its class (word in
lower case, other name, number, or code where letters and digits mix), at every place in the documents that hold e; others stay.
Copies count as documents.

Null text counts as empty.  Rows with null or repeated doc_id stand for themselves.  Terms are compared by a
64-bit hash of their lower-case form, entities by a 64-bit hash of kind and value.  All scans are linear in
the text (terms meet spans by binary search), also where digits or address characters run on without end.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Callable, Iterator
from math import log2

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import keyed, settled, small_batches, table, written
from .neardup import bloom, passes

KINDS = ("email", "ip", "card", "phone")
SECRET, REMOVED, GENERALISED = "secret", "term_removed", "term_generalised"
THRESHOLD = 0.9
SUPPORT = 2
SECRET_BITS = 60
HELD_TERMS = 100_000  # different terms that a task holds before it hands on their counts; results do not depend on it
LABELS = (*KINDS, SECRET)

# fixed values: the patterns of the base kinds.  A match can only begin where its run of characters does,
# so runs are entered once.
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_NAMED_SECRET = re.compile(r"""\b(?:[Pp]ass(?:word|wd|phrase)|[Ss]ecret|[Tt]oken|[Aa][Pp][Ii][ _-]?[Kk]ey|PASSWORD|SECRET|TOKEN)\b["']?\s?(?:=|:|is\b)\s?["']?([^\s"',;]{6,})""")
_RUN = re.compile(r"(?<![A-Za-z0-9])[A-Za-z0-9]{20,}+")
_CHANGE = re.compile(r"[0-9](?=[A-Za-z])|[A-Za-z](?=[0-9])")
_TERM = re.compile(r"\w+")


def _emails(text: str) -> Iterator[tuple[int, int]]:
    free = 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            yield start, m.end()
            free = m.end()
            at = text.find("@", free)
        else:
            free = max(free, start)
            at = text.find("@", at + 1)


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, number of kind, end) of the base kinds, by start, then kind."""
    out = [(s, 0, e) for s, e in _emails(text)]
    out += [(m.start(), 1, m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        if 14 <= m.end() - m.start() <= 40:
            digits = m[0].replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                out.append((m.start(), 2, m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 10 <= sum(map(str.isdigit, m[0])) <= 15:
                out.append((m.start(), 3, m.end()))
    return sorted(out)


def bits(value: str) -> float:
    """Length times the entropy of its characters."""
    n = len(value)
    return sum(-c * log2(c / n) for c in Counter(value).values())


def secret_spans(text: str, spans: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """(start, number of kind, end) of secrets that overlap no base span and no other, by start."""
    found = {m.span(1) for m in _NAMED_SECRET.finditer(text) if not m[1].isalpha()}
    found |= {m.span() for m in _RUN.finditer(text) if len(_CHANGE.findall(m[0])) >= 5 and bits(m[0]) >= SECRET_BITS}
    free, out = _free(spans), []
    for a, b in sorted(found):
        if free(a, b) and (not out or out[-1][2] <= a):
            out.append((a, len(KINDS), b))
    return out


def _free(spans: list[tuple[int, int, int]]) -> Callable[[int, int], bool]:
    """Whether a stretch overlaps no span; spans come by start."""
    starts, ends = [], []  # put together where they overlap
    for s, _, e in spans:
        if ends and s < ends[-1]:
            ends[-1] = max(ends[-1], e)
        else:
            starts.append(s)
            ends.append(e)

    def free(a: int, b: int) -> bool:
        i = bisect_left(starts, b)
        return not i or ends[i - 1] <= a

    return free


def _hash(*parts: str) -> int:
    return int.from_bytes(hashlib.blake2b("\0".join(parts).encode(), digest_size=8).digest(), "little", signed=True)


def outside_terms(text: str, spans: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """(term, start, end) of all words that overlap no span."""
    free, out, hashes = _free(spans), [], {}
    for m in _TERM.finditer(text):
        if free(*m.span()):
            t = m[0].lower()
            if t not in hashes:
                hashes[t] = _hash(t)
            out.append((hashes[t], *m.span()))
    return out


_SCAN = "row bigint, doc_id bigint, spans array<struct<start:int,kind:int,end:int>>, terms array<struct<term:bigint,start:int,end:int>>, entities array<bigint>, key bigint, n bigint"
_SPAN = pa.list_(pa.struct([("start", pa.int32()), ("kind", pa.int32()), ("end", pa.int32())]))
_TERMS = pa.list_(pa.struct([("term", pa.int64()), ("start", pa.int32()), ("end", pa.int32())]))


def scan(docs: DataFrame, key: str | None = None) -> DataFrame:
    """One row per document (row not null), and counts n of documents by hash of term (key not null).

    row is the column key of docs, or else a number given here.
    """
    small_batches(docs.sparkSession)
    names = ["row", "doc_id", "spans", "terms", "entities", "key", "n"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = TaskContext.get().partitionId() << 36
        seen: dict[str, int] = {}

        def counts() -> list:
            found = [(_hash(t), n) for t, n in seen.items()]
            seen.clear()
            return found

        def batch_of(rows: list, terms: list) -> pa.RecordBatch:
            pad = lambda values, kind: pa.array([*values, *[None] * len(terms)], kind)
            own = [pad([r[i] for r in rows], t) for i, t in enumerate((pa.int64(), pa.int64(), _SPAN, _TERMS, pa.list_(pa.int64())))]
            own += [pa.array([*[None] * len(rows), *(t[i] for t in terms)], pa.int64()) for i in (0, 1)]
            return pa.RecordBatch.from_arrays(own, names)

        for batch in batches:
            rows = []
            numbers = batch.column(2).to_pylist() if key else range(first, first + batch.num_rows)
            first += batch.num_rows
            for doc_id, text, row in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), numbers):
                text = text or ""
                spans = base_spans(text)
                spans = sorted(spans + secret_spans(text, spans))
                terms = outside_terms(text, spans) if spans else []
                rows.append((row, doc_id, [{"start": s, "kind": k, "end": e} for s, k, e in spans], [dict(zip(("term", "start", "end"), x)) for x in terms], list({_hash(LABELS[k], text[s:e].lower()) for s, k, e in spans})))
                for t in {t.lower() for t in set(_TERM.findall(text))}:
                    seen[t] = seen.get(t, 0) + 1
            yield batch_of(rows, counts() if len(seen) > HELD_TERMS else [])
        if seen:
            yield batch_of([], counts())

    return docs.select("doc_id", "text", *[key] * bool(key)).mapInArrow(run, _SCAN)


def disclosing(scanned: DataFrame, threshold: float = THRESHOLD, support: int = SUPPORT) -> DataFrame:
    """(row, term, removed): terms of documents that disclose an entity there; removed if they stand only with it.

    A term discloses no entity unless a share N**(threshold - 1) of its documents hold entities: terms that do
    not reach it are left out before pairs are counted.
    """
    docs = scanned.where("row is not null and size(spans) > 0")
    n = float(max(scanned.where("row is not null").count(), 1))
    n_e = docs.select(F.explode("entities").alias("entity")).groupBy("entity").agg(F.count("*").alias("n_e"))
    held = docs.select("row", F.explode(F.array_distinct(F.transform("terms", lambda x: x["term"]))).alias("term"))
    beside = held.groupBy("term").agg(F.count("*").alias("n_d")).where(F.col("n_d") >= support)
    n_t = scanned.where("key is not null").groupBy(F.col("key").alias("term")).agg(F.sum("n").alias("n_t"))
    may = written(beside.join(n_t, "term").where(F.col("n_d") >= F.col("n_t") * n ** (min(threshold, 1.0) - 1) * (1 - 1e-6)).select("term", "n_t"), "terms")
    pairs = held.join(may.select("term"), "term").join(docs.select("row", F.explode("entities").alias("entity")), "row")
    pairs = written(pairs.select("row", "term", "entity"), "pairs")
    rows = pairs.groupBy("term", "entity").agg(F.count("*").alias("n_te")).join(n_e, "entity").join(may, "term")
    pmi = F.log(F.lit(n) * F.col("n_te") / (F.col("n_t") * F.col("n_e")))
    own = F.log(F.lit(n) / F.col("n_e"))
    found = rows.where((F.col("n_te") >= support) & (own > 0) & (pmi >= threshold * own - 1e-9)).select("term", "entity", (pmi >= own - 1e-9).alias("removed"))
    return pairs.join(found, ["term", "entity"]).groupBy("row", "term").agg(F.max("removed").alias("removed"))


def marked(scanned: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """row, doc_id, spans, and terms (array of start, end, removed) of documents with spans; only these can have terms."""
    rows = scanned.where("row is not null and size(spans) > 0")
    places = rows.where("size(terms) > 0").select("row", F.explode("terms").alias("x")).select("row", "x.*")
    hits = places.join(disclosing(scanned, threshold), ["row", "term"])
    hits = hits.groupBy(F.col("row").alias("r")).agg(F.array_sort(F.collect_list(F.struct("start", "end", "removed"))).alias("terms"))
    return rows.select("row", "doc_id", "spans").join(hits, F.col("row") == F.col("r"), "left").drop("r")


def with_spans(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """row, doc_id, spans and terms as in marked, of all documents."""
    scanned = written(scan(docs), "scanned")
    some = marked(scanned, threshold)
    rest = scanned.where("row is not null and size(spans) = 0").select("row", "doc_id", "spans")  # these stay where they are
    return some.unionByName(rest.withColumn("terms", F.lit(None).cast(some.schema["terms"].dataType)))


def sanitise(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """docs with every span in the text replaced by its class, or by nothing for removed terms; n_chars follows.

    Texts of files are not stored on the way: the places to replace are kept by a key of the row, what led to them
    is deleted, and docs is read again.  A filter of the keys lets rows without such places stay where they are.
    """
    spark, names, schema = docs.sparkSession, docs.columns, docs.schema
    plain = {c: f"c{i}" for i, c in enumerate(names)}  # names that clash with none of those added
    rows = keyed(docs.toDF(*plain.values()))
    texts = rows.select(F.col(plain["doc_id"]).alias("doc_id"), F.col(plain["text"]).alias("text"), "_row")
    marks = settled(spark, "marked", lambda: marked(written(scan(texts, "_row"), "scanned"), threshold).select(F.col("row").alias("_row"), "spans", "terms"))
    held = spark.sparkContext.broadcast(bloom(marks, "_row"))

    @F.arrow_udf("boolean")
    def may(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for keys in columns:
            yield pa.array(passes(held.value, keys.to_numpy(zero_copy_only=False)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = []
            for text, spans, terms in zip(*(batch.column(c).to_pylist() for c in (plain["text"], "spans", "terms"))):
                texts.append(apply(text, spans or [], terms or []) if text and (spans or terms) else text)
            columns = {c: batch.column(plain[c]) for c in names}
            columns["text"] = pa.array(texts, columns["text"].type)
            if "n_chars" in columns:
                columns["n_chars"] = pa.array([n if t is None else len(t) for n, t in zip(columns["n_chars"].to_pylist(), texts)], columns["n_chars"].type)
            yield pa.RecordBatch.from_arrays([columns[c] for c in names], names)

    changed = rows.where(may("_row")).join(marks, "_row", "left").drop("_row").mapInArrow(run, schema)
    others = rows.where(~may("_row")).drop("_row").toDF(*names)
    if "n_chars" in names:
        others = others.withColumn("n_chars", F.coalesce(F.char_length("text"), "n_chars").cast(schema["n_chars"].dataType))
    return changed.union(others)


def _class(term: str) -> str:
    if not any(map(str.isdigit, term)):
        return "[WORD]" if term.islower() else "[NAME]"
    return "[CODE]" if any(map(str.isalpha, term)) else "[NUMBER]"


def apply(text: str, spans: list[dict], terms: list[dict]) -> str:
    """The text with overlapping spans taken as one and named after the first."""
    cuts = [(x["start"], x["end"], f"[{LABELS[x['kind']].upper()}]") for x in spans]
    cuts += [(x["start"], x["end"], "" if x["removed"] else _class(text[x["start"] : x["end"]])) for x in terms]
    out, at = [], 0
    for s, e, name in sorted(cuts):
        if s >= at:
            out += [text[at:s], name]
        at = max(at, e)
    return "".join([*out, text[at:]])


def op2_sanitise(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spans of personal data in all documents."""
    return digests(with_spans(table(spark, sf_dir, "documents").select("doc_id", "text")))


def digests(rows: DataFrame) -> DataFrame:
    """Counts by kind, n_private of all kinds together, and lists of spans."""

    def named(spans: Column, labels: tuple) -> Column:
        kinds = F.array(*map(F.lit, labels))
        return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.element_at(kinds, x["kind"] + 1), x["start"].cast("string"), x["end"].cast("string"))), ",")

    base = F.filter("spans", lambda x: x["kind"] < len(KINDS))
    terms = F.coalesce("terms", F.array().cast("array<struct<start:int,end:int,removed:boolean>>"))
    extra = F.transform(terms, lambda x: F.struct(x["start"].alias("start"), (F.lit(len(LABELS)) + (~x["removed"]).cast("int")).alias("kind"), x["end"].alias("end")))
    count = lambda k: F.size(F.filter("spans", lambda x: x["kind"] == k)).cast("bigint")
    return rows.select(
        "doc_id", *(count(k).alias(f"n_{name}") for k, name in enumerate(LABELS)), F.size("spans").cast("bigint").alias("n_private"),
        F.sha2(named(base, KINDS).cast("binary"), 256).alias("base_sha256"), named(F.array_sort(F.concat("spans", extra)), (*LABELS, REMOVED, GENERALISED)).alias("spans"),
    )
