"""Bounded-space online packing of tokenised documents into sequences of a fixed size.

Each task keeps at most ``OPEN`` open windows.  A document is cut into full windows, which leave at
once, and a rest.  The rest goes whole into the open window that it fills best; if it fits nowhere and
no window may be opened, the fullest one is topped up with the first part of the rest and leaves full,
and what remains opens a window of its own.  At the end of a task its open windows are poured together,
so at most one is not full; these last ones of all tasks are poured together again by groups, and what
stays at the end of a group is cut at powers of two, where nothing is padded.

The contract of a piece allows a cut anywhere, and topping up is where this method cuts instead of leaving
the fullest window with padding.

Null and empty texts have the end id alone.  Each row is one piece; rows with equal doc_id are packed
each on its own.
"""

from __future__ import annotations

import re
import zlib
from array import array
from collections.abc import Iterator
from unicodedata import is_normalized

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import small_batches, table, written

SIZE = 2048
OPEN = 16
END_ID = 1
CACHE = 400_000
LEFT_PER_GROUP = 256
VOCABULARY = "word_bpe_49k.json"
#: What str.split() takes for white space and the tokenizer does not.
NOT_BLANK = "\x1c\x1d\x1e\x1f"

PIECES = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"
_FIRST = PIECES + ", ids binary"


def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in byte-level vocabularies: printable ones for themselves."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in own]
    return {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(rest)}


class WordTokens(dict):
    """Ids of a text by a tokenizer that never joins across white space: each distinct word is encoded once.

    A word of letters alone, with or without marks at its end, goes to the merges as it is after
    lower-casing; any other goes through the whole tokenizer.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        super().__init__()
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.merges = self.tokenizer.model.tokenize
        self.letters = byte_letters()
        self.pieces: dict[str, bytes] = {}

    def _piece(self, piece: str) -> bytes:
        if (got := self.pieces.get(piece)) is None:
            letters = piece if piece.isascii() else piece.encode().decode("latin-1").translate(self.letters)
            got = self.pieces[piece] = array("I", [t.id for t in self.merges(letters)]).tobytes()
        return got

    def __missing__(self, word: str) -> bytes:
        core = word.rstrip(".,;:!?")
        plain = core.isalpha()
        if plain and core.isascii():
            low = core.lower()
        elif plain:
            low = core.replace("\u03a3", "\u03c3").lower()
            plain = low.isalpha() and is_normalized("NFC", word)
        if plain:
            got = self._piece(low) + self._piece(word[len(core) :]) if len(core) < len(word) else self._piece(low)
        else:
            got = array("I", self.tokenizer.encode(word, add_special_tokens=False).ids).tobytes()
        self[word] = got
        return got

    def encode(self, texts: list[str]) -> list[bytes]:
        out, get = [], self.__getitem__
        for i, text in enumerate(texts):
            if i % 64 == 0:
                for held in (self, self.pieces):
                    if len(held) > CACHE:
                        held.clear()
            odd = any(c in text for c in NOT_BLANK)
            out.append(b"".join(map(get, re.findall(r"[^\t-\r ]+", text) if odd else text.split())))
        return out


class Packer:
    """Open windows of one task; each is a list of pieces (doc_id, start, ids, doc_tokens) and its fill."""

    def __init__(self, tag: int, size: int = SIZE, windows: int = OPEN):
        self.tag, self.size, self.windows = tag, size, windows
        self.open: list[list] = []
        self.made = 0
        self.rows: list[tuple] = []

    def emit(self, pieces: list[tuple], left: bool = False) -> None:
        sequence, at = self.tag << 36 | self.made, 0
        self.made += 1
        for doc, start, ids, tokens in pieces:
            n = len(ids) // 4
            self.rows.append((doc, start, n, zlib.crc32(ids), tokens, sequence, at, ids if left else None))
            at += n

    def _put(self, window: list, piece: tuple) -> None:
        window[0] += len(piece[2]) // 4
        window[1].append(piece)
        if window[0] == self.size:
            self.open.remove(window)
            self.emit(window[1])

    def add(self, doc, start: int, ids: bytes, tokens: int) -> None:
        full = self.size * 4
        while len(ids) >= full:
            self.emit([(doc, start, ids[:full], tokens)])
            start, ids = start + self.size, ids[full:]
        n = len(ids) // 4
        if not n:
            return
        fits = [w for w in self.open if w[0] + n <= self.size]
        if fits:
            self._put(max(fits, key=lambda w: w[0]), (doc, start, ids, tokens))
        elif len(self.open) < self.windows:
            self.open.append([n, [(doc, start, ids, tokens)]])
        else:
            fullest = max(self.open, key=lambda w: w[0])
            room = self.size - fullest[0]
            self._put(fullest, (doc, start, ids[: 4 * room], tokens))
            self.open.append([n - room, [(doc, start + room, ids[4 * room :], tokens)]])

    def pour(self) -> None:
        """Empties the emptiest windows into the fullest until at most one is not full."""
        while len(self.open) > 1:
            least = min(self.open, key=lambda w: w[0])
            self.open.remove(least)
            for doc, start, ids, tokens in least[1]:
                while ids and self.open:
                    target = max(self.open, key=lambda w: w[0])
                    take = 4 * (self.size - target[0])
                    part, ids = ids[:take], ids[take:]
                    self._put(target, (doc, start, part, tokens))
                    start += len(part) // 4
                if ids:
                    self.add(doc, start, ids, tokens)

    def powers(self) -> None:
        """Cuts what is open into sequences whose lengths are powers of two."""
        for window in self.open:
            pieces = window[1]
            for bit in reversed(range(self.size.bit_length())):
                if not (need := window[0] & (1 << bit)):
                    continue
                own = []
                while need:
                    doc, start, ids, tokens = pieces.pop(0)
                    n = min(need, len(ids) // 4)
                    own.append((doc, start, ids[: 4 * n], tokens))
                    if ids[4 * n :]:
                        pieces.insert(0, (doc, start + n, ids[4 * n :], tokens))
                    need -= n
                self.emit(own)
        self.open = []

    def taken(self, schema: pa.Schema) -> pa.RecordBatch:
        rows, self.rows = self.rows, []
        columns = list(zip(*rows)) or [[]] * len(schema)
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema)], schema=schema)


def _schema(with_ids: bool) -> pa.Schema:
    names = [x.split()[0] for x in PIECES.split(", ")]
    return pa.schema([(n, pa.int64()) for n in names] + [("ids", pa.binary())] * with_ids)


def pack(docs: DataFrame, path: str, size: int = SIZE, windows: int = OPEN, end_id: int = END_ID) -> DataFrame:
    """One row per piece of a document (doc_id, text) in a sequence."""
    small_batches(docs.sparkSession)
    spark = docs.sparkSession
    end = np.array([end_id], "<u4").tobytes()

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, packer, schema = WordTokens(path), Packer(TaskContext.get().partitionId(), size, windows), _schema(True)
        for batch in batches:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            for doc, ids in zip(batch.column(0).to_pylist(), encoder.encode(texts)):
                packer.add(doc, 0, ids + end, len(ids) // 4 + 1)
            yield packer.taken(schema)
        packer.pour()
        for window in packer.open:
            packer.emit(window[1], left=True)
        yield packer.taken(schema)

    def last(key, table):
        packer, schema = Packer((1 << 26) + key[0].as_py(), size, windows), _schema(False)
        rows = sorted(table.to_pylist(), key=lambda r: (r["sequence_id"], r["offset"]))
        for r in rows:
            packer.add(r["doc_id"], r["start"], r["ids"], r["doc_tokens"])
        packer.pour()
        packer.powers()
        packer.rows = [r[:7] for r in packer.rows]
        return pa.Table.from_batches([packer.taken(schema)])

    packed = written(docs.select("doc_id", "text").mapInArrow(first, _FIRST), "packed")
    left = packed.where("ids is not null").withColumn("g", F.floor(F.shiftright("sequence_id", 36) / LEFT_PER_GROUP).cast("bigint"))
    merged = left.groupBy("g").applyInArrow(last, PIECES)
    return packed.where("ids is null").drop("ids").unionByName(merged)


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents packed into sequences of at most 2048 ids."""
    from boxdraw import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path(VOCABULARY))
