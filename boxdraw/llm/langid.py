"""Language identification by unigram pieces, summed over all segmentations.

The pieces are those of a fixed public vocabulary.  For each language their probabilities are learnt
from all labelled texts: counts from the vocabulary's own segmentation, then one round of
expectation-maximisation over all segmentations of the words seen.  The likelihood of a word is the
sum over all its segmentations (forward algorithm), that of a text the product over its words; all
languages are scored at once and the score is the winner's share of the likelihoods.

Words, and then the uses of pieces over the different words, are counted in the tasks, so the driver gets one
number for each piece and language, whatever the number of texts and words.  Rows count as often as they stand
there.  All labelled languages are learnt, and scored ``COLUMNS`` at a time.  In learning and in scoring, all words
count; those of more than ``LONGEST`` points go in parts.  ``sample`` and ``words_by_language`` give a small set of
texts and their commonest words for models fitted by hand; no query uses them.

A text that is null or holds no letter is ``und`` with score 0.  With nothing to learn from, all are ``und``.
Rows with a null or repeated doc_id are predicted like any other.  ``predict`` replaces columns named lang_pred
or score.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import small_batches, table, written

VOCABULARY = "piece_bpe_32k.model"
SAMPLE = 400
COLUMNS = 64
LONGEST = 48
TRAINED_WORDS = 15_000
FLOOR = 1e-9
CACHE = 250_000
BLOCK = 4096
HELD_WORDS = 100_000
#: Uses of pieces are summed in whole numbers of this part of one, so that their order does not matter.
GRAIN = 1 << 16
UNKNOWN = "und"


def pieces_of(path: str) -> dict[str, int]:
    """Pieces of the vocabulary that are plain text."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    plain = [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
    return {p: i for i, p in enumerate(plain)}


def words_of(text: str) -> list[str]:
    """Lower-cased words without the marks at their ends."""
    return [x for w in text.lower().split() if (x := w.rstrip(".,;:!?"))]


def parts_of(word: str) -> list[str]:
    """A word as it is looked up: marked at its start, in parts of at most ``LONGEST`` points."""
    return [("" if i else "▁") + word[i : i + LONGEST] for i in range(0, len(word), LONGEST)]


class Trie:
    """All prefixes of the pieces as numbered nodes; a step from a node by a code point is one hash lookup."""

    def __init__(self, pieces: dict[str, int]):
        self.longest = max(map(len, pieces), default=1)
        nodes, keys = {"": 0}, []
        for p in pieces:
            for i in range(1, len(p) + 1):
                if p[:i] not in nodes:
                    keys.append(nodes[p[: i - 1]] << 21 | ord(p[i - 1]))
                    nodes[p[:i]] = len(nodes)
        self.piece = np.full(len(nodes), -1, np.int64)
        self.piece[[nodes[p] for p in pieces]] = list(pieces.values())
        self.bits = max(4, (4 * len(nodes)).bit_length())
        self.keys, self.to = np.full(1 << self.bits, -1, np.int64), np.full(1 << self.bits, -1, np.int64)
        todo, slot = np.arange(len(keys)), self._slot(keys := np.array(keys, np.int64))
        while len(todo):
            free = self.keys[slot] < 0
            self.keys[slot[free]] = keys[todo[free]]
            done = self.keys[slot] == keys[todo]
            self.to[slot[done]] = todo[done] + 1
            todo, slot = todo[~done], (slot[~done] + 1) & (1 << self.bits) - 1

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def step(self, nodes: np.ndarray, points: np.ndarray) -> np.ndarray:
        """The node behind each node and code point; -1: none."""
        keys = nodes << 21 | points
        slot = self._slot(keys)
        held = self.keys[slot]
        out = np.where(held == keys, self.to[slot], -1)
        todo = np.flatnonzero((held != keys) & (held >= 0))
        while len(todo):
            slot[todo] = (slot[todo] + 1) & (1 << self.bits) - 1
            held = self.keys[slot[todo]]
            same = held == keys[todo]
            out[todo[same]] = self.to[slot[todo[same]]]
            todo = todo[~same & (held >= 0)]
        return out


class Lattice:
    """All segmentations of some words: a state for each place in a word, an edge for each piece at a place.

    Edges are in order of their place within the word, so that all words advance together.
    """

    def __init__(self, trie: Trie, words: list[str]):
        points = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.int64)
        lengths = np.array(list(map(len, words)), np.int64)
        ends = np.cumsum(lengths)
        owner, at = np.repeat(np.arange(len(words)), lengths), np.arange(len(points))
        stop = ends[owner]
        node, starts, stops, pieces = np.zeros(len(points), np.int64), [], [], []
        for n in range(trie.longest):
            inside = at + n < stop[at]
            at, node = at[inside], node[inside]
            node = trie.step(node, points[at + n])
            piece = np.where(node >= 0, trie.piece[node], -1)
            hit = piece >= 0 if n else slice(None)  # a single point that is in no piece has piece -1
            starts.append(at[hit])
            stops.append(at[hit] + n + 1)
            pieces.append(piece[hit])
            at, node = at[node >= 0], node[node >= 0]
        start, stop, piece = (np.concatenate(x) for x in (starts, stops, pieces))
        word = owner[start]
        place = (start - (ends - lengths)[word]).astype(np.int16)
        order = np.argsort(place, kind="stable")
        self.word, self.piece = word[order], piece[order]
        self.start, self.stop = start[order] + self.word, stop[order] + self.word
        self.bounds = np.searchsorted(place[order], np.arange(int(lengths.max(initial=0)) + 1))
        self.first, self.last = ends - lengths + np.arange(len(words)), ends + np.arange(len(words))

    def ahead(self, weights: np.ndarray) -> np.ndarray:
        """For each state, the sum over the ways from the start of the word; weights holds a row for each edge."""
        sums = np.zeros((int(self.last[-1]) + 1, weights.shape[1]))
        sums[self.first] = 1.0
        for lo, hi in zip(self.bounds, self.bounds[1:]):
            sums[self.stop[lo:hi]] += sums[self.start[lo:hi]] * weights[lo:hi]
        return sums

    def behind(self, weights: np.ndarray) -> np.ndarray:
        """For each state, the sum over the ways to the end of the word."""
        sums = np.zeros((int(self.last[-1]) + 1, weights.shape[1]))
        sums[self.last] = 1.0
        for lo, hi in zip(self.bounds[-2::-1], self.bounds[:0:-1]):
            np.add.at(sums, self.start[lo:hi], sums[self.stop[lo:hi]] * weights[lo:hi])
        return sums


class Model:
    """Piece probabilities by language; forward sums of words, cached."""

    def __init__(self, pieces: dict[str, int], languages: list[str], probs: np.ndarray):
        self.trie, self.languages = Trie(pieces), languages
        self.pieces = pieces
        self.probs = np.vstack((probs, np.full((1, len(languages)), FLOOR)))  # the last row is for piece -1
        self.index: dict[str, int] = {}
        self.table = np.zeros((1024, len(languages)))
        self.points = np.zeros(1024)

    def parts(self) -> tuple[dict[str, int], list[str], np.ndarray]:
        """What makes the same model in a task."""
        return self.pieces, self.languages, self.probs[:-1]

    def forward(self, words: list[str]) -> np.ndarray:
        """Log of the sum over all segmentations of each word, by language."""
        lattice = Lattice(self.trie, words)
        blocks = range(0, max(len(self.languages), 1), COLUMNS)
        last = np.hstack([lattice.ahead(self.probs[lattice.piece, lo : lo + COLUMNS])[lattice.last] for lo in blocks])
        return np.where(last > 0, np.log(np.maximum(last, 1e-300)), -700.0)

    def expected(self, words: list[str], times: list[int], language: int) -> np.ndarray:
        """Expected use of each piece over all segmentations of words that occur so many times."""
        out = np.zeros(len(self.probs))
        for lo in range(0, len(words), BLOCK):
            lattice = Lattice(self.trie, words[lo : lo + BLOCK])
            weights = self.probs[lattice.piece][:, [language]]
            ahead, behind = lattice.ahead(weights)[:, 0], lattice.behind(weights)[:, 0]
            total = ahead[lattice.last]
            share = np.divide(np.array(times[lo : lo + BLOCK], float), total, out=np.zeros(len(total)), where=total > 0)
            used = ahead[lattice.start] * weights[:, 0] * behind[lattice.stop] * share[lattice.word]
            out += np.bincount(lattice.piece + 1, used, len(out))[np.r_[1 : len(out), 0]]
        return out[:-1]

    def _learn(self, words: list[str]) -> None:
        parts = [(n, x) for n, w in enumerate(words) for x in parts_of(w)]
        rows = np.zeros((len(words), len(self.languages)))
        for lo in range(0, len(parts), BLOCK):
            some = parts[lo : lo + BLOCK]
            np.add.at(rows, [n for n, _ in some], self.forward([x for _, x in some]))
        at = len(self.index)
        while at + len(words) > len(self.table):
            self.table = np.concatenate((self.table, np.zeros_like(self.table)))
            self.points = np.concatenate((self.points, np.zeros_like(self.points)))
        self.table[at : at + len(words)] = rows
        self.points[at : at + len(words)] = [len(w) + 1 if any(map(str.isalpha, w)) else 0 for w in words]
        self.index.update(zip(words, range(at, at + len(words))))

    def score(self, texts: list[str | None]) -> list[tuple[str, float]]:
        """Language and its share for each text."""
        return [x[:2] for x in self.fits(texts)]

    def fits(self, texts: list[str | None]) -> list[tuple[str, float, np.ndarray]]:
        """Language, its share, and the log-likelihood a code point of each word with a letter, for each text."""
        out = []
        for lo in range(0, len(texts), 64):
            good = [t if t and self.languages and any(map(str.isalpha, t)) else None for t in texts[lo : lo + 64]]
            split = [words_of(t) if t else [] for t in good]
            if len(self.index) * max(len(self.languages), COLUMNS) > CACHE * COLUMNS:
                self.index.clear()
            if new := list(set().union(*split).difference(self.index)):
                self._learn(new)
            for t, words in zip(good, split):
                if t is None:
                    out.append((UNKNOWN, 0.0, np.zeros(0)))
                    continue
                at = [self.index[w] for w in words]
                rows, points = self.table[at], self.points[at]
                total = rows.sum(axis=0)
                share = np.exp(total - total.max())
                best = int(share.argmax())
                out.append((self.languages[best], float(share[best] / share.sum()), rows[points > 0, best] / points[points > 0]))
        return out


def segmented(words: dict[str, int], sp, pieces: dict[str, int]) -> np.ndarray:
    """Uses of each piece in the vocabulary's own segmentation of words that occur so many times."""
    out = np.zeros(len(pieces))
    for w, n in words.items():
        for p in sp.encode(w, out_type=str):
            if (i := pieces.get(p)) is not None:
                out[i] += n
    return out


def train(words: dict[str, dict[str, int]], path: str) -> Model:
    """A model from the words of each language with their counts."""
    import sentencepiece

    pieces, languages = pieces_of(path), sorted(words)
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    table = lambda f: np.stack([f(k, words[lang]) for k, lang in enumerate(languages)], axis=1) if languages else np.zeros((len(pieces), 0))
    model = Model(pieces, languages, _smooth(table(lambda _, held: segmented(held, sp, pieces))))
    return Model(pieces, languages, _smooth(table(lambda k, held: _expected(model, held, k))))


def _expected(model: Model, words: dict[str, int], language: int) -> np.ndarray:
    parts = [(x, n) for w, n in words.items() for x in parts_of(w)]
    return model.expected([x for x, _ in parts], [n for _, n in parts], language)


def _smooth(counts: np.ndarray) -> np.ndarray:
    shared = counts.sum(axis=1, keepdims=True) + 0.1
    prior = shared / shared.sum()
    return (counts + 2000 * prior) / (counts.sum(axis=0) + 2000)


def sample(labelled: DataFrame, per_language: int = SAMPLE) -> DataFrame:
    """(lang, text): at most per_language different whole texts of each language, by a hash of doc_id and text."""
    small_batches(labelled.sparkSession)
    rows = labelled.where("lang is not null and text is not null").select("lang", F.xxhash64("doc_id", "text").alias("h"), "text")
    sizes = written(rows.groupBy("lang").agg(F.count("*").alias("n")), "sizes")
    # about four times as many as asked for; what is too few after that is a language of few different texts
    rows = rows.withColumn("h", F.struct(F.pmod("h", F.lit(1 << 30)).alias("m"), "h"))
    keys = rows.select("lang", "h").join(F.broadcast(sizes), "lang").where("h.m * n < " + str(4 * per_language * (1 << 30))).select("lang", "h").dropDuplicates()
    least = keys.withColumn("i", F.row_number().over(Window.partitionBy("lang").orderBy("h"))).where(F.col("i") <= per_language)
    bound = written(least.groupBy("lang").agg(F.max("h").alias("most")), "bounds")
    return written(rows.join(F.broadcast(bound), "lang").where("h <= most").dropDuplicates(["lang", "h"]).select("lang", "text"), "sample")


def word_counts(texts: DataFrame) -> DataFrame:
    """(lang, word, n) of (lang, text) rows; each language also has a row without word."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, Counter] = {}

        def rows() -> pa.RecordBatch:
            found = [(lang, w, n) for lang, c in seen.items() for w, n in [*c.items(), (None, 0)]]
            seen.clear()
            return pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], t) for i, t in enumerate((pa.string(), pa.string(), pa.int64()))], ["lang", "word", "n"])

        for batch in batches:
            for lang, text in zip(*(c.to_pylist() for c in batch.columns)):
                seen.setdefault(lang, Counter()).update(words_of(text))
                if sum(map(len, seen.values())) > HELD_WORDS:
                    yield rows()
        yield rows()

    return texts.select("lang", "text").mapInArrow(count, "lang string, word string, n bigint").groupBy("lang", "word").agg(F.sum("n").alias("n"))


def words_by_language(texts: DataFrame, most: int = TRAINED_WORDS) -> dict[str, dict[str, int]]:
    """The commonest words of (lang, text) rows with their counts; languages without words are in it too."""
    first = Window.partitionBy("lang").orderBy(F.col("word").isNotNull(), F.desc("n"), "word")
    out: dict[str, dict[str, int]] = {}
    for lang, word, n in word_counts(texts).withColumn("i", F.row_number().over(first)).where(F.col("i") <= most + 1).drop("i").orderBy("lang", F.desc("n"), "word").collect():
        out.setdefault(lang, {})
        if word is not None:
            out[lang][word] = n
    return out


def _uses(words: DataFrame, languages: list[str], n_pieces: int, make: Callable[[], Callable[[dict[str, int], int], np.ndarray]]) -> np.ndarray:
    """Uses of pieces by language, summed over all words; make gives, in a task, the uses in some words of a language."""
    number = {lang: k for k, lang in enumerate(languages)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        uses, sums = None, {}
        for batch in batches:
            uses = uses or make()
            held: dict[str, dict[str, int]] = {}
            for lang, word, n in zip(*(c.to_pylist() for c in batch.columns)):
                held.setdefault(lang, {})[word] = n
            for lang, some in held.items():
                sums[number[lang]] = sums.get(number[lang], 0) + uses(some, number[lang])
        for k, x in sums.items():
            whole = np.rint(x * GRAIN).astype(np.int64)
            at = np.flatnonzero(whole)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), k)), pa.array(at), pa.array(whole[at])], ["k", "piece", "n"])

    out = np.zeros((n_pieces, len(languages)))
    rows = words.select("lang", "word", "n").mapInArrow(run, "k bigint, piece bigint, n bigint").groupBy("k", "piece").agg(F.sum("n").alias("n")).toPandas()
    out[rows["piece"].to_numpy(np.int64), rows["k"].to_numpy(np.int64)] = rows["n"].to_numpy(float) / GRAIN
    return out


def learnt(labelled: DataFrame, path: str) -> Model:
    """The model of all (doc_id, lang, text) rows; rows without lang or text teach nothing."""
    small_batches(labelled.sparkSession)
    words = written(word_counts(labelled.where("lang is not null and text is not null")), "words")
    languages = sorted(r[0] for r in words.select("lang").distinct().collect())
    words, pieces = words.where("word is not null"), pieces_of(path)

    def plain():
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        held = pieces_of(path)
        return lambda some, _: segmented(some, sp, held)

    model = Model(pieces, languages, _smooth(_uses(words, languages, len(pieces), plain)))
    shared = labelled.sparkSession.sparkContext.broadcast(model.parts())

    def summed():
        own = Model(*shared.value)
        return lambda some, k: _expected(own, some, k)

    return Model(pieces, languages, _smooth(_uses(words, languages, len(pieces), summed)))


def _batches(texts: pa.Array, rows: int = 256) -> Iterator[list[str | None]]:
    for lo in range(0, len(texts), rows):
        yield texts.slice(lo, rows).to_pylist()


def reach(model: Model, held_out: DataFrame) -> tuple[float, float]:
    """(what 95 of 100 held-out (lang, text) rows reach by the median word, spread of a word), in log-likelihood a code point.

    All rows are scored and the quantile is exact.
    """
    small_batches(held_out.sparkSession)
    shared = held_out.sparkSession.sparkContext.broadcast(model.parts())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Model(*shared.value)
        for batch in batches:
            found = [x for texts in _batches(batch.column(0)) for _, _, x in own.fits(texts) if len(x)]
            rows = [(float(np.median(x)), float(x.sum()), float((x * x).sum()), len(x)) for x in found]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.float64(), pa.float64(), pa.float64(), pa.int64()))], ["m", "s", "q", "n"])

    rows = written(held_out.where("text is not null").select("text").mapInArrow(run, "m double, s double, q double, n bigint"), "reached")
    s, q, n, rows_n = rows.agg(F.sum("s"), F.sum("q"), F.sum("n"), F.count("*")).first()
    return (-np.inf, 0.0) if not n else (_quantile(rows, "m", rows_n, 0.05), max(q / n - (s / n) ** 2, 0.0) ** 0.5)


def _quantile(rows: DataFrame, column: str, n: int, share: float) -> float:
    """The exact quantile of n values, between neighbours in proportion: a range is narrowed by counts until few values are left."""
    at = share * (n - 1)
    first, last = int(np.floor(at)), int(np.ceil(at))
    out, held = [], {}
    for rank in (first, last):
        if rank not in held:
            some, before = rows.select(F.col(column).alias("x")), rank
            while True:
                low, high, size = some.agg(F.min("x"), F.max("x"), F.count("*")).first()
                if low == high or size <= 10_000:
                    break
                step = (high - low) / 1000
                b = F.floor((F.col("x") - low) / step)
                for k, c in sorted(tuple(r) for r in some.groupBy(b.alias("b")).count().collect()):
                    if before < c:
                        break
                    before -= c
                some = some.where(b == k)
            held[rank] = low if low == high else sorted(r[0] for r in some.collect())[before]
        out.append(held[rank])
    return out[0] + (out[1] - out[0]) * (at - first)


def understood(docs: DataFrame, model: Model, bounds: tuple[float, float], margin: float) -> DataFrame:
    """The rows of docs whose text is in a learnt language: the median word comes within margin of bounds.

    The median of few words strays further, so short texts have three deviations of it besides.  Only the
    texts go through Python.
    """
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model.parts())
    least, spread = bounds

    def good(lang: str, x: np.ndarray) -> bool:
        return lang != UNKNOWN and len(x) > 0 and bool(np.median(x) >= least - margin - 3 * spread / len(x) ** 0.5)

    @F.arrow_udf("boolean")
    def known(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        own = Model(*shared.value)
        for texts in columns:
            yield pa.array([good(lang, x) for some in _batches(texts) for lang, _, x in own.fits(some)], pa.bool_())

    return docs.where(known("text"))


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """docs with lang_pred and score; only the text is looked at."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model.parts())
    kind = pa.struct([("lang", pa.string()), ("score", pa.float64())])

    @F.arrow_udf("lang string, score double")
    def scored(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        own = Model(*shared.value)
        for texts in columns:
            found = [x for some in _batches(texts) for x in own.score(some)]
            yield pa.StructArray.from_arrays([pa.array([x for x, _ in found], pa.string()), pa.array([y for _, y in found], pa.float64())], fields=list(kind))

    found = docs.withColumn("_found", scored("text"))
    return found.withColumns({"lang_pred": F.col("_found.lang"), "score": F.col("_found.score")}).drop("_found")


def part() -> Column:
    """Quarter of a document by the CRC of its id."""
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4))


def op7_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Languages of all documents, learnt from three quarters of the labels."""
    from boxdraw import _tokenizer_assets

    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "text")
    model = learnt(docs.where(part() != 2), _tokenizer_assets.path(VOCABULARY))
    return predict(docs.select("doc_id", "text"), model).select("doc_id", F.coalesce(part() == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")
