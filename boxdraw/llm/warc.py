"""Zstandard WARC archives with a dictionary, written and read by Spark tasks.

An archive starts with a skippable frame that holds the dictionary of all other frames; each record is
one frame.  The reader loads the dictionary first, decodes one frame after another from a stream and
checks every record: version line, mandatory headers, lengths, digests and the closing blank lines.

Of pages with the same payload the one with the smallest page_id is a response; the others are revisits
that carry headers alone and refer to it.  The pages are joined with the groups of equal payloads that
have two members or more, so a payload that is very common meets a table of one row for it.

A task writes its archives under names of its own attempt; only the manifest rows of tasks that ended
well say which archives count, so a lost or repeated task leaves no record twice.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import partitions, plain_text, shared_path, small_batches, table, written

# fixed values of the formats
SKIPPABLE = 0x184D2A5D
VERSION = "WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
ID = "urn:page:"

ARCHIVE_BYTES = 256 << 20
DICTIONARY_BYTES = 64 << 10
SAMPLE_BYTES = 4 << 20
LEVEL = 3

RECORDS = "page_id bigint, url string, record_type string, refers_to bigint, payload_bytes bigint, payload_digest string, payload binary"


class BadArchive(ValueError):
    """An archive or a record that breaks the format."""


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _uri(page_id: int | None) -> str:
    return f"<{ID}{'' if page_id is None else page_id}>"


def _clean(value: str | None) -> str:
    return "".join(c for c in value or "" if c not in "\r\n")


def record(page_id: int | None, url: str | None, payload: bytes, sha: str, refers_to: int | None, revisit: bool) -> bytes:
    """One WARC record; a revisit has the HTTP headers of the page and none of its payload."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    lines = [VERSION, f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {_uri(page_id)}", "WARC-Date: 1970-01-01T00:00:00Z", f"WARC-Target-URI: {_clean(url)}", f"WARC-Payload-Digest: sha1:{sha}", f"WARC-Block-Digest: sha1:{digest(block)}", "Content-Type: application/http; msgtype=response"]
    if revisit:
        lines += [f"WARC-Refers-To: {_uri(refers_to)}", f"WARC-Profile: {PROFILE}"]
    lines.append(f"Content-Length: {len(block)}")
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse(data: bytes) -> tuple:
    """Checks one record and returns its row (order of RECORDS)."""
    head, gap, rest = data.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not gap or lines[0] != VERSION:
        raise BadArchive("no WARC version line")
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(": "), "") for line in lines[1:])
    if missing := {"WARC-Type", "WARC-Record-ID", "WARC-Date", "Content-Length"} - fields.keys():
        raise BadArchive(f"header missing: {sorted(missing)}")
    n = int(fields["Content-Length"])
    if len(rest) != n + 4 or rest[n:] != b"\r\n\r\n":
        raise BadArchive("record length")
    block = rest[:n]
    if fields.get("WARC-Block-Digest", f"sha1:{digest(block)}") != f"sha1:{digest(block)}":
        raise BadArchive("block digest")
    http, gap, payload = block.partition(b"\r\n\r\n")
    if not gap:
        raise BadArchive("no HTTP headers")
    length = next((int(x.split(b":")[1]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:")), -1)
    sha, kind = fields["WARC-Payload-Digest"].removeprefix("sha1:"), fields["WARC-Type"]
    if kind == "response" and (len(payload) != length or digest(payload) != sha):
        raise BadArchive("payload")
    if kind == "revisit" and payload:
        raise BadArchive("a revisit with a payload")
    page = lambda uri: int(x) if (x := uri.strip("<>").removeprefix(ID)) else None
    return page(fields["WARC-Record-ID"]), fields.get("WARC-Target-URI"), kind, page(fields["WARC-Refers-To"]) if kind == "revisit" else None, length, sha, payload if kind == "response" else None


def dictionary(samples: list[bytes]) -> bytes:
    """A dictionary trained on samples, or their first bytes where they are too few to train on."""
    import zstandard

    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[:DICTIONARY_BYTES] or b"\0" * 8


class Writer:
    """One archive on a binary stream."""

    def __init__(self, out, words: bytes):
        import zstandard

        self.out, self.size, self.records = out, 8 + len(words), 0
        out.write(SKIPPABLE.to_bytes(4, "little") + len(words).to_bytes(4, "little") + words)
        self.frames = zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(words), write_checksum=True)

    def add(self, data: bytes) -> None:
        frame = self.frames.compress(data)
        self.out.write(frame)
        self.size, self.records = self.size + len(frame), self.records + 1


def read(stream, chunk: int = 1 << 20) -> Iterator[tuple]:
    """Rows of an archive; holds one record and one chunk at a time."""
    import zstandard

    head = stream.read(8)
    if len(head) < 8 or int.from_bytes(head[:4], "little") != SKIPPABLE:
        raise BadArchive("no dictionary frame")
    words = stream.read(n := int.from_bytes(head[4:], "little"))
    if len(words) != n:
        raise BadArchive("dictionary cut off")
    if words[:4] == b"\x28\xb5\x2f\xfd":  # the dictionary may itself be compressed
        words = zstandard.ZstdDecompressor().decompressobj().decompress(words)
    frames = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(words))
    data = b""
    while data or (data := stream.read(chunk)):
        frame, out = frames.decompressobj(), []
        while not frame.eof:
            if not data and not (data := stream.read(chunk)):
                raise BadArchive("frame cut off")
            out.append(frame.decompress(data))
            data = frame.unused_data if frame.eof else b""
        yield parse(b"".join(out))


def filesystem(path: str):
    """pyarrow's file system for a URI, and the path in it; executors use it for archives."""
    from pyarrow import fs

    if "://" not in path and not path.startswith("file:"):
        return fs.LocalFileSystem(), path
    return fs.FileSystem.from_uri(path if "://" in path else "file://" + path.removeprefix("file:"))


def classified(pages: DataFrame, least: int = 0) -> DataFrame:
    """(page_id, url, html, sha, refers_to): refers_to is the response's page_id for revisits."""
    pages = pages.select("page_id", "url", plain_text("html").alias("html"))
    data = F.encode("html", "UTF-8")
    keyed = pages.withColumns({"hash": F.sha2(data, 256), "size": F.octet_length(data)})
    groups = keyed.where(F.col("size") >= least).groupBy("hash").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("hash", "first")
    return keyed.join(groups, "hash", "left").select("page_id", "url", "html", F.when(~F.col("page_id").eqNullSafe(F.col("first")), F.col("first")).alias("refers_to"))


def write_archives(pages: DataFrame, folder: str, least: int = 0, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Writes archives of about archive_bytes below folder; returns the manifest (path, records, bytes)."""
    small_batches(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, root = filesystem(folder)
        files.create_dir(root, recursive=True)
        writer, made, name = None, [], ""

        def close() -> None:
            writer.out.close()
            made.append((name, writer.records, writer.size))

        for batch in batches:
            for page_id, url, html, refers_to in zip(*(c.to_pylist() for c in batch.columns)):
                payload = html.encode()
                if writer is None:
                    samples, total = [], 0
                    for text in batch.column(2).to_pylist():
                        if total < SAMPLE_BYTES and text:
                            samples.append(text.encode()[: 128 << 10])
                            total += len(samples[-1])
                    name = f"{root}/pages-{uuid.uuid4().hex}.warc.zst"
                    writer = Writer(files.open_output_stream(name), dictionary(samples))
                writer.add(record(page_id, url, payload, digest(payload), refers_to, refers_to is not None))
                if writer.size >= archive_bytes:
                    close()
                    writer = None
        if writer is not None:
            close()
        yield pa.RecordBatch.from_arrays([pa.array([m[0] for m in made], pa.string()), pa.array([m[1] for m in made], pa.int64()), pa.array([m[2] for m in made], pa.int64())], ["path", "records", "bytes"])

    rows = classified(pages, least).mapInArrow(run, "path string, records bigint, bytes bigint")
    return written(rows, "manifest")


def read_archives(manifest: DataFrame, folder: str, payloads: bool = True) -> DataFrame:
    """All records of the archives in a manifest, checked; one archive at a time in a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("payload", pa.binary())])
        files, _ = filesystem(folder)

        def batch_of(rows: list) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), schema)], schema=schema)

        for batch in batches:
            for path, records in zip(*(c.to_pylist() for c in batch.columns)):
                rows, count, size = [], 0, 0
                with files.open_input_stream(path) as stream:
                    for row in read(stream):
                        rows.append(row if payloads else (*row[:6], None))
                        count, size = count + 1, size + (len(row[6] or b"") if payloads else 64)
                        if size > 16 << 20:
                            yield batch_of(rows)
                            rows, size = [], 0
                if count != records:
                    raise BadArchive(f"{count} records in {path}, {records} in the manifest")
                if rows:
                    yield batch_of(rows)

    spark = manifest.sparkSession
    return manifest.select("path", "records").repartition(partitions(spark), "path").mapInArrow(run, RECORDS)


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pages written as WARC records and read back."""
    folder = shared_path(spark, "warc")
    manifest = write_archives(table(spark, sf_dir, "pages"), folder)
    return read_archives(manifest, folder, payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
