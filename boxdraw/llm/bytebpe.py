"""Byte-level BPE: vectorised pre-tokenisation, cached pair merging, and decoding.

Code points become classes (letter, number, other, white space by what follows, apostrophe that can
open a contraction).  Each class is a function from a small set of scanner states to itself; composing
them is associative, so the state before every code point comes from a scan in blocks: the functions of
all blocks are composed column by column, the block functions are chained, and a second sweep fills in
the states.  A table then says where a piece starts.  The result equals matching the fixed pattern of
the vocabulary from left to right, without a regular expression.

Pieces are merged by rank, once for each distinct piece (bounded cache).  Null text counts as empty;
an empty text has no ids.  Byte offsets of the tokens are kept and decoding restores the bytes.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import small_batches, table

RANKS = "byte_bpe_multi_50k.tiktoken"
CACHE = 300_000
SLAB = 1 << 20
BLOCK = 256

# scanner states: what the piece now open is made of
FRESH, LETTERS, NUMBERS, OTHERS, SPACES, ONE_SPACE, LAST_OF_SHORT, TWO_OF_SHORT = range(8)
# classes of code points
LETTER, NUMBER, OTHER, SHORT2, SHORT3, SPACE_MORE, BLANK_LAST, SPACE_LAST, CUT = range(9)


def _machine() -> tuple[np.ndarray, np.ndarray]:
    """next state and whether a piece starts, by class and state."""
    to, starts = np.zeros((9, 8), np.uint8), np.zeros((9, 8), bool)
    opens = {LETTER: LETTERS, NUMBER: NUMBERS, OTHER: OTHERS, SHORT2: LAST_OF_SHORT, SHORT3: TWO_OF_SHORT, SPACE_MORE: SPACES, BLANK_LAST: ONE_SPACE, SPACE_LAST: FRESH, CUT: FRESH}
    goes_on = {LETTER: (LETTERS, ONE_SPACE), NUMBER: (NUMBERS, ONE_SPACE), OTHER: (OTHERS, ONE_SPACE), SHORT2: (OTHERS, ONE_SPACE), SHORT3: (OTHERS, ONE_SPACE), SPACE_MORE: (SPACES,)}
    joined = {LETTER: LETTERS, NUMBER: NUMBERS, OTHER: OTHERS, SHORT2: OTHERS, SHORT3: OTHERS, SPACE_MORE: SPACES}
    for c in range(9):
        for s in range(8):
            if c != CUT and s in (LAST_OF_SHORT, TWO_OF_SHORT):
                to[c, s] = FRESH if s == LAST_OF_SHORT else LAST_OF_SHORT
            elif s in goes_on.get(c, ()):
                to[c, s] = joined[c]
            else:
                to[c, s], starts[c, s] = opens[c], c != CUT
    return to, starts


_kinds: list[np.ndarray] = []


def kinds() -> np.ndarray:
    """Class of each code point: LETTER, NUMBER, OTHER or SPACE_MORE for white space."""
    if not _kinds:
        import regex

        every = "".join(map(chr, (*range(0xD800), *range(0xE000, 0x110000))))
        out = np.full(0x110000, OTHER, np.uint8)
        for pattern, kind in ((r"\p{L}+", LETTER), (r"\p{N}+", NUMBER), (r"\p{White_Space}+", SPACE_MORE)):
            for m in regex.finditer(pattern, every):
                lo, hi = m.span()
                out[ord(every[lo]) : ord(every[hi - 1]) + 1] = kind
        _kinds.append(out)
    return _kinds[0]


def classes(points: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """Classes of code points; cuts are the places of the separators between texts (each is a CUT)."""
    kind = kinds()[points]
    space = kind == SPACE_MORE
    inside = np.ones(len(points), bool)
    inside[cuts] = False
    after, second = np.zeros(len(points), points.dtype), np.zeros(len(points), points.dtype)
    after[:-1] = np.where(inside[1:], points[1:], 0)
    second[:-2] = np.where(inside[1:-1] & inside[2:], points[2:], 0)
    last = np.zeros(len(points), bool)
    last[:-1] = space[:-1] & ~space[1:] & inside[1:]
    kind[last] = np.where(points[last] == 32, BLANK_LAST, SPACE_LAST)
    quote = np.flatnonzero(points == 39)
    a, b = after[quote], second[quote]
    s, t, m, d, r, e, v, ell = map(ord, "stmdrevl")
    short = (a == s) | (a == t) | (a == m) | (a == d)
    longer = ((a == r) & (b == e)) | ((a == v) & (b == e)) | ((a == ell) & (b == ell))
    kind[quote[short]], kind[quote[longer]] = SHORT2, SHORT3
    kind[cuts] = CUT
    return kind


def piece_starts(kind: np.ndarray) -> np.ndarray:
    """Whether a piece starts at each place, by a blocked scan over transition functions."""
    to, starts = _machine()
    rows = max(1, -(-len(kind) // BLOCK))
    padded = np.full(rows * BLOCK, CUT, np.uint8)
    padded[: len(kind)] = kind
    columns = np.ascontiguousarray(padded.reshape(rows, BLOCK).T).astype(np.intp) * 8
    flat = to.ravel()
    through = np.tile(np.arange(8, dtype=np.uint8), (rows, 1))
    for column in columns:
        through = flat[column[:, None] + through]
    state = np.zeros(rows, np.uint8)
    at = FRESH
    for i, f in enumerate(through.tolist()):
        state[i] = at
        at = f[at]
    begin, opened = np.empty((BLOCK, rows), bool), starts.ravel()
    for j, column in enumerate(columns):
        here = column + state
        begin[j] = opened[here]
        state = flat[here]
    return begin.T.ravel()[: len(kind)]


class ByteBPE:
    """Encoder and decoder for a rank file; one per worker task."""

    def __init__(self, path: str):
        with open(path, "rb") as f:
            self.rank = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.bytes_of = {i: b for b, i in self.rank.items()}
        self.cache: dict[bytes, bytes] = {}

    def merge(self, piece: bytes) -> list[int]:
        """Ids of one piece: of the adjacent pairs that have a rank, the lowest, leftmost, joins first."""
        rank = self.rank
        if (whole := rank.get(piece)) is not None:
            return [whole]
        n = len(piece)
        ends, back = list(range(1, n + 1)), list(range(-1, n - 1))  # part i is piece[i:ends[i]]
        heap = [(r, i, i + 2) for i in range(n - 1) if (r := rank.get(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, end = heapq.heappop(heap)
            j = ends[i]
            if j == 0 or j >= n or ends[j] != end:
                continue  # one of the two has been joined since
            ends[i], ends[j] = end, 0
            if end < n:
                back[end] = i
                if (r := rank.get(piece[i : ends[end]])) is not None:
                    heapq.heappush(heap, (r, i, ends[end]))
            if (p := back[i]) >= 0 and (r := rank.get(piece[p:end])) is not None:
                heapq.heappush(heap, (r, p, end))
        out, i = [], 0
        while i < n:
            out.append(rank[piece[i : ends[i]]])
            i = ends[i]
        return out

    def _packed(self, piece: bytes) -> bytes:
        if len(self.cache) >= CACHE:
            self.cache.clear()
        got = np.array(self.merge(piece), "<u4").tobytes()
        if len(piece) <= 64:
            self.cache[piece] = got
        return got

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        out: list[bytes] = []
        lo = 0
        while lo < len(texts):
            hi, size = lo, 0
            while hi < len(texts) and (hi == lo or size + len(texts[hi]) < SLAB):
                size += len(texts[hi]) + 1
                hi += 1
            out += self._slab(texts[lo:hi])
            lo = hi
        return out

    def _slab(self, texts: list[str]) -> list[bytes]:
        joined = "\0".join(texts) + "\0"
        points = np.frombuffer(joined.encode("utf-32-le"), "<u4")
        cuts = np.cumsum([len(t) + 1 for t in texts]) - 1
        start = np.flatnonzero(piece_starts(classes(points, cuts)))
        wide = (points > 0x7F).astype(np.uint8) + (points > 0x7FF) + (points > 0xFFFF)
        at = np.arange(len(points) + 1)
        at[1:] += np.cumsum(wide, dtype=np.int64)
        data, get = joined.encode(), self.cache.get
        first = np.searchsorted(start, np.concatenate(([0], cuts[:-1] + 1)))
        marks, cut_at = at[start], at[cuts].tolist()
        out = []
        for k, end in enumerate(cut_at):
            own = marks[first[k] : first[k + 1] if k + 1 < len(first) else len(marks)].tolist()
            own.append(end)
            out.append(b"".join([get(p) or self._packed(p) for p in (data[a:b] for a, b in zip(own, own[1:]))]))
        return out

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, np.frombuffer(ids, "<u4").tolist()))

    def offsets(self, ids: bytes) -> np.ndarray:
        """Byte offset of each token in the text."""
        lengths = [len(self.bytes_of[i]) for i in np.frombuffer(ids, "<u4").tolist()]
        return np.concatenate(([0], np.cumsum(lengths[:-1], dtype=np.int64))) if lengths else np.zeros(0, np.int64)


def texts_of(batch: pa.RecordBatch, name: str = "text") -> list[str]:
    return [t or "" for t in batch.column(batch.schema.get_field_index(name)).to_pylist()]


def encode(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, ids (ARRAY<INT>) and offsets (ARRAY<INT>, bytes) of each text."""
    schema = "doc_id bigint, ids array<int>, offsets array<int>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = ByteBPE(path)
        for batch in batches:
            ids = bpe.encode(texts_of(batch))
            arrays = [batch.column(0), pa.array([np.frombuffer(x, "<i4") for x in ids], pa.list_(pa.int32())), pa.array([bpe.offsets(x).astype("i4") for x in ids], pa.list_(pa.int32()))]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "ids", "offsets"])

    return docs.select("doc_id", "text").mapInArrow(run, schema)


def decode(tokens: DataFrame, path: str) -> DataFrame:
    """doc_id and bytes of each row of ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = ByteBPE(path)
        for batch in batches:
            rows = [bpe.decode(np.array(x or [], "<u4").tobytes()) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.binary())], ["doc_id", "data"])

    return tokens.select("doc_id", "ids").mapInArrow(run, "doc_id bigint, data binary")


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents encoded and decoded again; digests of both."""
    small_batches(spark)
    from boxdraw import _tokenizer_assets

    path = _tokenizer_assets.path(RANKS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = ByteBPE(path)
        for batch in batches:
            ids = bpe.encode(texts_of(batch))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array([hashlib.sha256(x).hexdigest() for x in ids], pa.string()), pa.array([hashlib.sha256(bpe.decode(x)).hexdigest() for x in ids], pa.string())],
                ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return table(spark, sf_dir, "documents").select("doc_id", "text").mapInArrow(run, "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string")
