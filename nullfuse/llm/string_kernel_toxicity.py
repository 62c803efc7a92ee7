"""Toxicity by a support vector machine on a gap-weighted subsequence kernel.

Two words are alike by the letter triples they share as subsequences, each
weighted by decay to the power of its span, so letters put in between or left
out cost little. Nystroem landmarks turn the kernel into a few features for a
linear machine. The decision function is a sum over landmarks, hence one weight
per triple: scoring needs the triples' weights only, a table of fixed size.

Labels are given per document. Training splits labelled documents into
sentences and words: words that stand out in documents labelled toxic are the
positive examples, words of the others the negative ones. A document scores as
its worst word does.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nullfuse.shipping import ship

from .common import documents, ids_and_text, release, slices, texts_of

#: Labelled documents used for training at most, chosen by a hash of doc_id.
TRAINING_DOCUMENTS = 6000
LANDMARKS = 400
NEGATIVE_WORDS = 6000
#: A triple's letters lie within so many characters.
REACH = 5
DECAY = 0.6
#: Longer words are read in overlapping windows of this length.
WINDOW = 14
THRESHOLD = 0.7
MEMO = 150_000
#: Bytes of text scored at a time.
SLICE = 1 << 20
_CLASSES = 64
#: Look-alikes read as letters (fixed values).
_ALIKE = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i"}
_EDGE = re.compile(r"^[\W_]+|[\W_]+$")
_SPELLED = re.compile(r"(?<!\S)(?:\w[ .*_-]){3,}\w(?!\w)")


def _codes() -> np.ndarray:
    table = np.array([37 + i % 27 for i in range(0x250)], np.int64)
    for i in range(26):
        table[97 + i] = table[65 + i] = 1 + i
    for i in range(10):
        table[48 + i] = 27 + i
    for a, b in _ALIKE.items():
        table[ord(a)] = 1 + ord(b) - 97
    return table


_CODES = _codes()
_OFFSETS = [(0, j, k) for j, k in combinations(range(1, REACH), 2)]


def coded(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Windows of the words as rows of letter classes (0: past the end), and the word of each."""
    rows, owner = [], []
    for i, w in enumerate(words):
        last = max(0, len(w) - WINDOW)
        for at in [*range(0, last, WINDOW // 2), last]:
            rows.append(w[at : at + WINDOW])
            owner.append(i)
    flat = np.frombuffer("".join(r.ljust(WINDOW, "\0") for r in rows).encode("utf-32-le"), "<u4").astype(np.int64)
    codes = np.where(flat == 0, 0, _CODES[np.where(flat < len(_CODES), flat, 128 + flat % 256)])
    return codes.reshape(-1, WINDOW), np.array(owner, np.int64)


def triples(codes: np.ndarray) -> Iterator[tuple[np.ndarray, float]]:
    """Triple numbers of the rows (0: none), and their weight, for each placing of three letters."""
    for at in range(codes.shape[1] - 2):
        for _, j, k in _OFFSETS:
            if at + k < codes.shape[1]:
                c = codes[:, at + k]
                yield np.where(c > 0, (codes[:, at] * _CLASSES + codes[:, at + j]) * _CLASSES + c, 0), DECAY ** (k + 1)


def lengths(codes: np.ndarray) -> np.ndarray:
    """Length of each row's vector of triples: a triple's component sums the weights of all its placings."""
    columns, n = codes.shape[1], len(codes)
    spans = [(at, j, k) for at in range(columns - 2) for _, j, k in _OFFSETS if at + k < columns]
    if not spans:
        return np.zeros(n)
    keys = np.empty((n, len(spans)), np.int32)
    for p, (at, j, k) in enumerate(spans):
        c = codes[:, at + k]
        keys[:, p] = np.where(c > 0, ((codes[:, at] * _CLASSES + codes[:, at + j]) * _CLASSES + c) * 8 + k, 0)
    keys.sort(axis=1)
    flat = keys.ravel()
    first = np.append(True, flat[1:] >> 3 != flat[:-1] >> 3)
    first[:: len(spans)] = True
    start = np.flatnonzero(first)
    sums = np.add.reduceat(np.where(flat > 7, DECAY ** ((flat & 7) + 1.0), 0), start)
    return np.sqrt(np.bincount(start // len(spans), sums * sums, n))


def normed(codes: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """Sum of the triples' weights over the length of each row's vector; zero for rows without a triple."""
    total = np.zeros(len(codes), np.float32)
    for number, decay in triples(codes):
        total += np.float32(decay) * weights[number]
    return total / np.maximum(lengths(codes), 1e-6)


def vectors(codes: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Normed triple vectors over the known triples (for training)."""
    place = np.full(_CLASSES**3, len(known))
    place[known] = np.arange(len(known))
    wide, row = len(known) + 1, np.arange(len(codes)) * (len(known) + 1)
    out = np.zeros(len(codes) * wide, np.float32)
    for number, decay in triples(codes):
        out[row + place[number]] += decay  # a row occurs once in each placing
    out = out.reshape(-1, wide)
    out /= np.maximum(lengths(codes), 1e-6).astype(np.float32)[:, None]
    return out[:, :-1]


_SENTENCE = re.compile(r"[.!?\n]+\s")


def sentence_words(text: str) -> set[str]:
    """The distinct words of a sentence in lower case, without marks at their
    edges; letters spelled one by one count as a word as well."""
    return {w for w in (_EDGE.sub("", x) for x in text.split()) if w} | {re.sub(r"[\W_]", "", m) for m in _SPELLED.findall(text)}


def linear_svm(x: np.ndarray, y: np.ndarray, cost: np.ndarray, passes: int = 15) -> np.ndarray:
    """Weights of the hinge-loss machine (last one: bias), by dual coordinate ascent."""
    x = np.hstack([x, np.ones((len(x), 1))])
    w, alpha = np.zeros(x.shape[1]), np.zeros(len(x))
    square = (x * x).sum(1)
    order = np.random.default_rng(7)
    for _ in range(passes):
        for i in order.permutation(len(x)):
            new = min(max(alpha[i] + (1 - y[i] * (x[i] @ w)) / square[i], 0), cost[i])
            if new != alpha[i]:
                w += (new - alpha[i]) * y[i] * x[i]
                alpha[i] = new
    return w


def train(rows: list[tuple[str, int]]) -> dict:
    """The model from labelled texts: triple weights, bias and the two numbers of the
    calibration. With no toxic example every score is low."""
    toxic, clean, bags = Counter(), Counter(), []
    seen: tuple[set[int], set[int]] = (set(), set())
    for text, label in rows:
        bags.append((set(), label))
        for sentence in _SENTENCE.split(text.lower()):
            bag = sentence_words(sentence)
            bags[-1][0].update(bag)
            if (key := hash(sentence)) not in seen[bool(label)]:  # copies of a document count once
                seen[bool(label)].add(key)
                (toxic if label else clean).update(bag)
    n_toxic = sum(bool(label) for _, label in bags)
    n_clean = len(bags) - n_toxic
    model = {"weights": np.zeros(_CLASSES**3, np.float32), "bias": -1.0, "slope": 1.0, "shift": -3.0}
    chance = len(seen[1]) / max(1, len(seen[0]) + len(seen[1]))

    def evidence(w: str) -> float:
        """Log-likelihood ratio of a word's share of toxic sentences against that of all sentences."""
        n, m = toxic[w], clean[w]
        share = n / (n + m)
        return n * math.log(share / chance) + (m * math.log((1 - share) / (1 - chance)) if m else 0)

    marked = sorted((w for w, n in toxic.items() if n > 2 and n > 4 * clean[w] and evidence(w) > 8), key=lambda w: (-evidence(w), w))[:2000] if seen[0] else []
    if not marked or not clean:
        return model
    rng = np.random.default_rng(7)
    frequent = [w for w, _ in clean.most_common(NEGATIVE_WORDS // 3)]
    rest = sorted(set(clean) - set(frequent))
    negative = frequent + [rest[i] for i in rng.choice(len(rest), min(len(rest), NEGATIVE_WORDS - len(frequent)), replace=False)]
    for _ in range(2):
        words = marked + negative
        y = np.where(np.arange(len(words)) < len(marked), 1.0, -1.0)
        half = LANDMARKS // 2
        codes = coded([w[:WINDOW] for w in words])[0]
        at = np.unique(np.concatenate([np.arange(min(half // 2, len(marked))), np.linspace(0, len(marked) - 1, half // 2).astype(int), len(marked) + rng.choice(len(negative), min(half, len(negative)), replace=False)]))
        known = np.unique(np.concatenate([n for n, _ in triples(codes[at])]))
        known = known[known > 0]
        landmarks = vectors(codes[at], known)
        kernel = np.concatenate([vectors(codes[i : i + 100], known) @ landmarks.T for i in range(0, len(codes), 100)])  # few rows at a time: they are wide
        value, vector = np.linalg.eigh(kernel[at])
        whiten = vector / np.sqrt(np.maximum(value, 1e-3))
        w = linear_svm(kernel @ whiten, y, np.array([min(float(toxic[w]), 40.0) for w in marked] + [2.0] * len(negative)))
        weights = np.zeros(_CLASSES**3)
        weights[known] = landmarks.T @ (whiten @ w[:-1])
        model |= {"weights": weights.astype(np.float32), "bias": float(w[-1])}
        # clean words that still look toxic join the negative examples
        scores = margins(model, rest)
        negative = list(dict.fromkeys(negative + [rest[i] for i in np.argsort(-scores)[:800]]))
    vocabulary = sorted(set(toxic) | set(clean))
    margin = dict(zip(vocabulary, margins(model, vocabulary).tolist(), strict=True))
    best = np.array([max((margin[w] for w in bag), default=-1.5) for bag, _ in bags])
    labels = np.array([label for _, label in bags], float)
    # Platt's calibration, held back from the extremes
    goal = np.where(labels > 0, (n_toxic + 1) / (n_toxic + 2), 1 / (n_clean + 2))
    a, b = 2.0, 0.0
    for _ in range(200):
        p = 1 / (1 + np.exp(-np.clip(a * best + b, -30, 30)))
        g = np.array([((p - goal) * best).sum(), (p - goal).sum()])
        h = p * (1 - p) + 1e-9
        hess = np.array([[(h * best * best).sum(), (h * best).sum()], [(h * best).sum(), h.sum()]]) + 1e-3 * np.eye(2)
        step = np.linalg.solve(hess, g)
        a, b = a - step[0], b - step[1]
        if abs(step).max() < 1e-6:
            break
    del landmarks, kernel
    release()
    return model | {"slope": max(float(a), 1e-3), "shift": float(b)}


def margins(model: dict, words: list[str], at_once: int = 4_000) -> np.ndarray:
    """Decision values of words: the best of each word's windows."""
    out = np.full(len(words), -np.inf)
    order = sorted(range(len(words)), key=lambda i: len(words[i]))
    for start in range(0, len(words), at_once):
        at = np.array(order[start : start + at_once])
        codes, owner = coded([words[i] for i in at])
        longest = int(np.flatnonzero(codes.any(0)).max(initial=-1)) + 1
        np.maximum.at(out, at[owner], normed(np.ascontiguousarray(codes[:, :longest].T).T, model["weights"]) + model["bias"])
    return out


class Scorer(dict):
    """Memo from a raw word to its decision value."""

    def __init__(self, model: dict):
        self.model = model

    def scores(self, texts: list[str]) -> list[float]:
        if len(self) > MEMO:
            self.clear()
        texts = [t.lower() for t in texts]
        bags = [set(t.split()) for t in texts]
        spelled = [[re.sub(r"[\W_]", "", m) for m in _SPELLED.findall(t)] for t in texts]
        new = list({w for bag in bags for w in bag if w not in self} | {w for one in spelled for w in one if w not in self})
        self.update(zip(new, margins(self.model, [_EDGE.sub("", w) for w in new]).tolist(), strict=True))
        out = []
        for bag, more in zip(bags, spelled, strict=True):
            best = max(map(self.__getitem__, [*bag, *more]), default=-1.5)
            out.append(1 / (1 + math.exp(-min(max(self.model["slope"] * best + self.model["shift"], -30), 30))))
        return out


def held_out() -> F.Column:
    return (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1).alias("held_out")


def training_rows(docs: DataFrame, labels: DataFrame, limit: int = TRAINING_DOCUMENTS) -> list[tuple[str, int]]:
    """At most ``limit`` labelled documents outside the held-out third, by a hash of doc_id."""
    chosen = labels.where("toxic is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where(~held_out()).orderBy(F.xxhash64("doc_id"), "doc_id", "toxic").limit(limit)
    joined = ids_and_text(docs).join(F.broadcast(chosen), "doc_id")  # at most limit rows
    return [(r["text"] or "", r["toxic"]) for r in joined.orderBy("doc_id", "toxic").select("text", "toxic").collect()]


def score(docs: DataFrame, model: dict, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of docs.

    Null and blank text scores as a text whose worst word is plainly clean; a null
    doc_id is not held out; repeated rows get a row each; extra columns are not
    read; an empty table gives an empty result.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)  # 1 MB, whatever the corpus

    def own(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(held.value)
        for part in slices(batches, limit=SLICE):
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(scorer.scores(texts_of(part)), pa.float64())], ["doc_id", "score"])

    scored = ids_and_text(docs).mapInArrow(own, "doc_id long, score double")
    return scored.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def without_toxic(docs: DataFrame, model: dict, threshold: float = THRESHOLD) -> DataFrame:
    """docs without the rows that score at least ``threshold``; columns stay.

    Null and blank text stays; repeated rows stay or go alike; an empty table gives an
    empty result; only ``text`` is read.
    """
    ship(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(model)

    def keep(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(held.value)
        for part in slices(batches, limit=SLICE):
            yield part.filter(pa.array([s < threshold for s in scorer.scores(texts_of(part))], pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)


def labels_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def op7_string_kernel_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return score(docs, train(training_rows(docs, labels_of(spark, sf_dir))))
