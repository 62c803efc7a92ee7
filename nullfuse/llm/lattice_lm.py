"""Language-model scores from a subword lattice.

The pieces of an existing vocabulary weigh all segmentations of a word; a forward
recursion in log space sums them. Pieces never span two words, so the words of a
text are summed one by one, and the marginal of the text is their product with
the end's probability. The vocabulary at hand keeps merge orders as scores, no
log probabilities: a rank-frequency law of the scores gives the first weights,
and expected counts over all words of the training texts (the backward recursion)
give the next ones.

A chunk of documents numbers its words once. The numbered words, not the texts,
are counted across the corpus; a chunk gets count and marginal of each of its
words back and adds them up by number.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import bytes_of, documents, ids_and_text, materialize, slices
from .tokens import tokenizer_path

#: Bytes of text that number their words together.
CHUNK_BYTES = 20 << 20
#: Rounds of expected counts.
ROUNDS = 2
#: Expected count that every piece has besides.
FLOOR = 0.01
#: Words weighed at a time, and characters of those of one length.
TOGETHER = 60_000
CELLS = 1 << 16
_START = "▁"
_LN10 = math.log(10)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_SPREAD = np.uint64(0xD6E8FEB86659FD93)
_SLOT = np.uint64(44)


def vocabulary(path: str) -> tuple[list[str], np.ndarray]:
    """Pieces (single bytes as <0xHH>) and first log weights.

    A score of -r stands for the r-th merge; by the law of rank and frequency a
    piece of score s starts with a weight of 1 / (20 - s), a byte with a small one.
    """
    import sentencepiece

    held = sentencepiece.SentencePieceProcessor(model_file=path)
    own = [i for i in range(held.get_piece_size()) if not (held.is_control(i) or held.is_unknown(i) or held.is_byte(i) or held.is_unused(i))]
    pieces = [held.id_to_piece(i) for i in own]
    weights = np.array([1 / (20 + max(0.0, -held.get_score(i))) for i in own] + [1e-5] * 256)
    return pieces + [f"<0x{b:02X}>" for b in range(256)], np.log(weights / weights.sum())


class Lattice:
    """Log marginals and expected piece counts of many words at once.

    ``pieces`` ends with the 256 bytes, which spell characters without a piece.
    Substrings meet pieces by 64-bit rolling hashes.
    """

    def __init__(self, pieces: list[str], weights: np.ndarray):
        self.weights = np.append(weights, -np.inf)  # the last one, at -1, is of no piece
        self.bytes = len(pieces) - 256
        texts = pieces[: self.bytes]
        self.longest = max(map(len, texts), default=1)
        keys = np.zeros(len(texts), np.uint64)
        order = sorted(range(len(texts)), key=lambda i: len(texts[i]))
        for first in range(0, len(order), 4096):  # of like lengths, one character after the other
            part = order[first : first + 4096]
            for k in range(max(map(len, (texts[i] for i in part)))):
                at = np.array([i for i in part if len(texts[i]) > k])
                keys[at] = keys[at] * _BASE + np.array([ord(texts[i][k]) + 1 for i in at], np.uint64)
        self.number = np.argsort(keys)
        self.keys = keys[self.number]
        self.maybe = np.zeros(1 << 20, bool)
        self.maybe[(self.keys * _SPREAD) >> _SLOT] = True
        self.spelled: dict[int, list[int]] = {}

    def _find(self, keys: np.ndarray) -> np.ndarray:
        """Number of the piece of each hash, -1 for none."""
        flat = keys.ravel()
        some = np.flatnonzero(self.maybe[(flat * _SPREAD) >> _SLOT])
        at = np.minimum(np.searchsorted(self.keys, flat[some]), len(self.keys) - 1)
        out = np.full(len(flat), -1, np.int32)
        same = self.keys[at] == flat[some] if len(self.keys) else np.zeros(0, bool)
        out[some[same]] = self.number[at[same]]
        return out.reshape(keys.shape)

    def spelling(self, code: int) -> list[int]:
        """Numbers of the bytes of a character."""
        if code not in self.spelled:
            self.spelled[code] = [self.bytes + b for b in chr(code).encode()]
        return self.spelled[code]

    def arcs(self, codes: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """For each length of pieces: numbers and log weights by (start, word), and the starts that have any.
        ``codes`` holds characters by (place, word)."""
        n, words = codes.shape
        sums = np.zeros((n + 1, words), np.uint64)
        for j in range(n):
            sums[j + 1] = sums[j] * _BASE + (codes[j].astype(np.uint64) + np.uint64(1))
        out = []
        for length in range(1, min(n, self.longest) + 1):
            power = np.uint64(pow(int(_BASE), length, 1 << 64))
            number = self._find(sums[length:] - sums[:-length] * power)
            weight = self.weights[number]
            if length == 1:
                lost = number < 0
                for code in np.unique(codes[lost]).tolist():
                    weight[lost & (codes == code)] = self.weights[self.spelling(code)].sum()
            out.append((number, weight, np.isfinite(weight).any(axis=1)))
        return out

    @staticmethod
    def _sum(terms: list[np.ndarray]) -> np.ndarray:
        if len(terms) == 1:
            return terms[0]
        stacked = np.stack(terms)
        most = stacked.max(axis=0)
        return most + np.log(np.exp(stacked - most).sum(axis=0))

    def forward(self, arcs: list, n: int) -> np.ndarray:
        """Log probability of all ways to each place; single characters reach every one."""
        reach = np.zeros((n + 1, arcs[0][0].shape[1]))
        for j in range(1, n + 1):
            reach[j] = self._sum([reach[j - k] + w[j - k] for k, (_, w, live) in enumerate(arcs[:j], 1) if live[j - k]])
        return reach

    def backward(self, arcs: list, n: int) -> np.ndarray:
        reach = np.zeros((n + 1, arcs[0][0].shape[1]))
        for i in range(n - 1, -1, -1):
            reach[i] = self._sum([reach[i + k] + w[i] for k, (_, w, live) in enumerate(arcs[: n - i], 1) if live[i]])
        return reach

    @staticmethod
    def _alike(words: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Places of words of one length, and their characters by (place, word)."""
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        order = np.argsort(lengths, kind="stable")
        cuts = np.flatnonzero(np.diff(lengths[order])) + 1
        for group in np.split(order, cuts):
            n = int(lengths[group[0]])
            step = max(1, CELLS // n)
            for first in range(0, len(group), step):
                part = group[first : first + step]
                flat = "".join([words[i] for i in part.tolist()]).encode("utf-32-le")
                yield part, np.ascontiguousarray(np.frombuffer(flat, "<u4").reshape(-1, n).T)

    def log_marginals(self, words: list[str]) -> np.ndarray:
        """Log probability of each word with the mark of its start, over all segmentations."""
        out = np.zeros(len(words))
        for part, codes in self._alike([_START + w for w in words]) if words else ():
            out[part] = self.forward(self.arcs(codes), len(codes))[-1]
        return out

    def expected(self, words: list[str], counts: np.ndarray) -> np.ndarray:
        """Expected numbers of the pieces in so many occurrences of the words."""
        into = np.zeros(len(self.weights) - 1)
        for part, codes in self._alike([_START + w for w in words]) if words else ():
            n, arcs = len(codes), self.arcs(codes)
            ahead, behind = self.forward(arcs, n), self.backward(arcs, n)
            scale = np.log(counts[part]) - ahead[-1]
            for k, (number, weight, live) in enumerate(arcs, 1):
                at = np.flatnonzero(live)
                share = np.exp(ahead[at] + weight[at] + behind[at + k] + scale)
                known = number[at] >= 0
                into += np.bincount(number[at][known], share[known], len(into))
                if k == 1 and not known.all():
                    codes_lost, share_lost = codes[at][~known], share[~known]
                    for code in np.unique(codes_lost).tolist():
                        np.add.at(into, self.spelling(code), share_lost[codes_lost == code].sum())
        return into


def reweighted(expected: np.ndarray, ends: int) -> tuple[np.ndarray, float]:
    """New log weights of the pieces and of the end, which share one distribution."""
    total = math.log(expected.sum() + FLOOR * len(expected) + ends + FLOOR)
    return np.log(expected + FLOOR) - total, math.log(ends + FLOOR) - total


def held_out() -> F.Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 1, F.lit(False))


class _Numbers(dict):
    def __missing__(self, word: bytes) -> int:
        n = self[word] = len(self)
        return n


_NUMBERED = "chunk long, k int, word binary, c long, doc_ids array<long>, held array<boolean>, sizes binary, tokens binary"
_KINDS = (pa.int64(), pa.int32(), pa.binary(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.bool_()), pa.binary(), pa.binary())
_NAMES = ("chunk", "k", "word", "c", "doc_ids", "held", "sizes", "tokens")


def _numbered(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Chunks of (doc_id, text, held_out): a row per word with its occurrences in training
    texts, and one row with the documents as word numbers."""
    chunk, size = TaskContext.get().partitionId() << 32, 0
    number, doc_ids, held, tokens = _Numbers(), [], [], []

    def table(**columns: list) -> pa.RecordBatch:
        rows = len(next(iter(columns.values())))
        return pa.RecordBatch.from_arrays([pa.array(columns.get(n, [None] * rows), k) for n, k in zip(_NAMES, _KINDS, strict=True)], list(_NAMES))

    def done() -> Iterator[pa.RecordBatch]:
        flat = np.concatenate([np.zeros(0, np.uint32), *tokens])
        train = np.concatenate([np.zeros(0, np.uint32), *(t for t, out in zip(tokens, held, strict=True) if not out)])
        counts = np.bincount(train, minlength=len(number))
        words = list(number)
        for first in range(0, len(words), 50_000):
            part = words[first : first + 50_000]
            yield table(chunk=[chunk] * len(part), k=range(first, first + len(part)), word=part, c=counts[first : first + len(part)])
        press = zstandard.ZstdCompressor(level=1).compress
        sizes = np.fromiter(map(len, tokens), np.uint32, len(tokens))
        yield table(chunk=[chunk], doc_ids=[doc_ids], held=[held], sizes=[press(sizes.tobytes())], tokens=[press(flat.tobytes())])

    for part in slices(batches, limit=1 << 20):
        for doc_id, text, out in zip(part.column("doc_id").to_pylist(), bytes_of(part), part.column("held_out").to_pylist(), strict=True):
            if size and size + len(text) > CHUNK_BYTES:
                yield from done()
                chunk, size = chunk + 1, 0
                number, doc_ids, held, tokens = _Numbers(), [], [], []
            words = text.lower().split()
            tokens.append(np.fromiter(map(number.__getitem__, words), np.uint32, len(words)))
            doc_ids.append(doc_id)
            held.append(out)
            size += len(text) + 1
    if doc_ids:
        yield from done()


def _gathered(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches of at least TOGETHER rows, but for the last."""
    held, rows = [], 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows >= TOGETHER:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            held, rows = [], 0
    if rows:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


def _texts(words: pa.Array) -> list[str]:
    return [w.decode("utf-8", "replace") for w in words.to_pylist()]


def score(docs: DataFrame, rounds: int = ROUNDS, vocabulary_path: str | None = None) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, mixed_score for every row.

    ``score`` is the log10 marginal of the text over all segmentations into pieces,
    ``mixed_score`` the same where a word of the training texts is also a piece of its
    own, by its share, and the pieces stand for the share of words seen once.

    Rows whose crc32(doc_id) modulo 5 is 1 are held out of all counts. Null and blank
    text has the end alone; a null doc_id trains; repeated rows count and score each;
    with no training row every token is unknown and the vocabulary's first weights
    hold; an empty table gives an empty result; extra columns are not read. Counts
    cover all training texts.
    """
    spark = docs.sparkSession
    rows = ids_and_text(docs).withColumn("held_out", held_out())
    numbered = materialize(rows.mapInArrow(_numbered, _NUMBERED))
    # a word has one row a chunk, so no group is more than a sliver of the rows
    same = Window.partitionBy("word")
    asked = numbered.where("k is not null").select("chunk", "k", "word", "c")
    counted = materialize(asked.select("chunk", "k", "word", F.sum("c").over(same).alias("c"), (F.min("chunk").over(same) == F.col("chunk")).alias("leads")))
    types = counted.where("leads and c > 0").select("word", "c")
    told = types.agg(F.sum("c").alias("n"), F.count("*").alias("v"), F.count_if(F.col("c") == 1).alias("once")).first()
    ends = numbered.where("k is null").agg(F.sum(F.size(F.filter("held", lambda x: ~x)))).first()[0] or 0
    n, v = (told["n"] or 0) + ends, told["v"] + (ends > 0)
    pieces, weights = vocabulary(vocabulary_path or tokenizer_path("piece_bpe_32k.model"))
    end = math.log((ends + FLOOR) / (n + 2 * FLOOR))
    for _ in range(rounds if n > ends else 0):
        held = spark.sparkContext.broadcast((pieces, weights))  # as large as the vocabulary

        def expected(batches: Iterable[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            lattice = Lattice(*held.value)
            into = np.zeros(len(held.value[1]))
            for batch in _gathered(batches):
                into += lattice.expected(_texts(batch.column("word")), batch.column("c").to_numpy())
            at = np.flatnonzero(into)
            yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(into[at])], ["piece", "n"])

        sums = types.mapInArrow(expected, "piece int, n double").groupBy("piece").agg(F.sum("n").alias("n"))
        counts = np.zeros(len(pieces))
        for row in sums.collect():  # at most one row per piece of the vocabulary
            counts[row["piece"]] = row["n"]
        weights, end = reweighted(counts, ends)
    held = spark.sparkContext.broadcast((pieces, weights))

    def marginals(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lattice = Lattice(*held.value)
        for batch in _gathered(batches):
            words = batch.column("word").dictionary_encode()
            own = lattice.log_marginals(_texts(words.dictionary))[words.indices.to_numpy()]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("chunk", "k", "c")), pa.array(own)], ["chunk", "k", "c", "p"])

    answers = counted.mapInArrow(marginals, "chunk long, k int, c long, p double")
    bottom = math.log10(n + 0.5 * (v + 1))
    unseen = (told["once"] + 1) / (n + 2)
    log_seen, log_unseen = math.log1p(-unseen) - math.log(max(n, 1)), math.log(unseen)
    end_base, end_mixed = math.log10(ends + 0.5) - bottom, math.log((1 - unseen) * (ends + 1) / (n + 1))

    def chunk_scores(key: tuple, chunk: pa.Table, told: pa.Table) -> pa.Table:
        order = np.argsort(told.column("k").to_numpy())
        c, p = told.column("c").to_numpy()[order], told.column("p").to_numpy()[order]
        word = np.stack([c > 0, np.log10(c + 0.5) - bottom, p, np.logaddexp(np.log(np.maximum(c, 1e-300)) + log_seen, p + log_unseen)])
        open_ = zstandard.ZstdDecompressor().decompress
        sizes = np.frombuffer(open_(chunk.column("sizes")[0].as_py()), np.uint32).astype(np.int64)
        tokens = np.frombuffer(open_(chunk.column("tokens")[0].as_py()), np.uint32)
        out = np.zeros((len(word), len(sizes)))
        some = np.flatnonzero(sizes)
        if len(some):
            start = (np.cumsum(sizes) - sizes)[some]
            for row, values in zip(out, word, strict=True):
                row[some] = np.add.reduceat(values[tokens], start)
        known, base, plain, mixed = out
        return pa.table({
            "doc_id": chunk.column("doc_ids").combine_chunks().flatten(), "held_out": chunk.column("held").combine_chunks().flatten(),
            "n_tokens": sizes + 1, "n_known": known.astype(np.int64) + (ends > 0),
            "base_score": base + end_base, "score": (plain + end) / _LN10, "mixed_score": (mixed + end_mixed) / _LN10,
        })

    texts = numbered.where("k is null").select("chunk", "doc_ids", "held", "sizes", "tokens")
    done = texts.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(chunk_scores, "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double, mixed_score double")
    return done.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), "base_score", "score", "mixed_score")


def op6_lattice_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(documents(spark, sf_dir))
