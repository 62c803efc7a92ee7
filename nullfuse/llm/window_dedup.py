"""Removal of word windows that an earlier document also holds.

Every window of ``width`` words has a Rabin-Karp hash. Sending all of them
through a shuffle would multiply the input, so windows travel in runs first: a
window's least hash of an inner gram (its anchor) is the same wherever the window
occurs, consecutive windows with one anchor form a run, and only runs whose
anchor occurs in two documents go on. Runs that are equal as a whole are settled
by one hash. The windows of what is left, mostly at the edges of shared
passages, are counted one by one. Nothing is sampled: equal windows always meet.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nullfuse.shipping import ship

from .common import bytes_of, documents, ids_and_text, materialize, slices
from .words import BASES, Rolling, WordHashes, mixed, sliding_min

WIDTH = 50
#: Bytes of text hashed at a time.
SLICE = 1 << 20
GRAM = 8


def _runs(docs: list[list[bytes]], hashes: WordHashes, width: int, gram: int):
    """Runs of windows: document number, first window, number of windows, anchor, two lanes over the words covered."""
    sizes = np.fromiter(map(len, docs), np.int64, len(docs))
    ends = np.cumsum(sizes)
    values = hashes.rows(docs)
    if len(values) < width:
        empty = np.zeros(0, np.int64)
        return empty, empty, empty, empty.view("u8"), (), empty
    lanes = [Rolling(values[:, i].copy(), base) for i, base in enumerate(BASES)]
    anchor = sliding_min(mixed(lanes[0].every(gram)), width - gram + 1)
    doc = np.repeat(np.arange(len(docs)), sizes)[: len(anchor)]
    whole = np.arange(len(anchor)) + width <= ends[doc]
    first = np.ones(len(anchor), bool)
    first[1:] = (anchor[1:] != anchor[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(first & whole)
    # a run ends where the next one starts or where windows leave the document
    stop = np.minimum(np.append(np.flatnonzero(first), len(anchor))[np.searchsorted(np.flatnonzero(first), at, "right")], ends[doc[at]] - width + 1)
    covered = [lane.of(at, stop - 1 + width) for lane in lanes]
    starts = (ends - sizes)[doc[at]]
    return doc[at], at - starts, stop - at, anchor[at], (lanes, covered), starts


def _keys(part: pa.RecordBatch, docs: np.ndarray) -> list[pa.Array]:
    return [part.column(c).take(pa.array(docs)) for c in ("doc_id", "__version")]


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64) if len(x) else np.zeros(0, np.int64))


def repeated_spans(docs: DataFrame, width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """doc_id, __version, __spans: the windows of each row of docs (doc_id, __version,
    text) that also start in a document with a smaller doc_id, as an array of
    (first window, number of windows). Rows without any are left out."""

    def runs(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for part in slices(batches, limit=SLICE):
            doc, start, n, anchor, held, _ = _runs([t.split() for t in bytes_of(part)], hashes, width, gram)
            lanes = held[1] if held else (doc, doc)
            yield pa.RecordBatch.from_arrays([*_keys(part, doc), *map(_signed, (anchor, *lanes)), pa.array(start, pa.int64()), pa.array(n, pa.int64())], ["doc_id", "__version", "anchor", "lane_1", "lane_2", "start", "n"])

    keyed = docs.where(F.col("doc_id").isNotNull()).select("doc_id", "__version", "text")
    every = materialize(keyed.mapInArrow(runs, "doc_id long, __version long, anchor long, lane_1 long, lane_2 long, start long, n long"))
    shared = every.groupBy("anchor").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("anchor")
    found = materialize(every.join(shared, "anchor", "left_semi"))
    same = ["anchor", "lane_1", "lane_2", "n"]
    first = found.groupBy(same).agg(F.min("doc_id").alias("first_doc"))
    varied = first.groupBy("anchor").agg(F.count("*").alias("forms")).where("forms > 1").select("anchor", F.lit(True).alias("varied"))
    judged = materialize(found.join(first.join(varied, "anchor", "left"), same).select("doc_id", "__version", "start", "n", (F.col("doc_id") > F.col("first_doc")).alias("gone"), "varied"))
    opened = judged.where("not gone and varied").groupBy("doc_id", "__version").agg(F.collect_list(F.struct("start", "n")).alias("__spans"))  # at most a document's own

    def windows(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for part in slices(batches, limit=SLICE):
            texts = [t.split() for t in bytes_of(part)]
            lanes = [Rolling(v.copy(), b) for v, b in zip(hashes.rows(texts).T, BASES, strict=True)]
            offset = np.cumsum([0, *map(len, texts)])
            doc, at = [], []
            for i, spans in enumerate(part.column("__spans").to_pylist()):
                own = np.concatenate([np.arange(s["start"], s["start"] + s["n"]) for s in spans])
                doc.append(np.full(len(own), i))
                at.append(own)
            doc, at = np.concatenate(doc), np.concatenate(at)
            from_ = at + offset[doc]
            yield pa.RecordBatch.from_arrays([*_keys(part, doc), *(_signed(lane.of(from_, from_ + width)) for lane in lanes), pa.array(at, pa.int64())], ["doc_id", "__version", "lane_1", "lane_2", "start"])

    loose = materialize(keyed.join(opened, ["doc_id", "__version"]).mapInArrow(windows, "doc_id long, __version long, lane_1 long, lane_2 long, start long"))
    # a table of its own: the rows of a window that many documents share can be split between tasks
    earliest = materialize(loose.groupBy("lane_1", "lane_2").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high"))
    single = loose.join(earliest, ["lane_1", "lane_2"]).where("doc_id > low").select("doc_id", "__version", "start", F.lit(1).cast("long").alias("n"))
    return judged.where("gone").select("doc_id", "__version", "start", "n").union(single).groupBy("doc_id", "__version").agg(F.collect_list(F.struct("start", "n")).alias("__spans"))


def _with_spans(docs: DataFrame, width: int, gram: int) -> DataFrame:
    keyed = docs.withColumn("__version", F.xxhash64(F.coalesce("text", F.lit(""))))
    spans = repeated_spans(keyed, width, gram)
    return keyed.join(spans, ["doc_id", "__version"], "left")


def _kept(words: list, spans: list[dict] | None, width: int) -> np.ndarray | None:
    """Which words stay: the maximal intervals that the spans cover go. None: all stay."""
    if not spans:
        return None
    edge = np.zeros(len(words) + 1, np.int64)
    first = np.array([s["start"] for s in spans])
    np.add.at(edge, first, 1)
    np.add.at(edge, first + np.array([s["n"] for s in spans]) + width - 1, -1)
    return np.cumsum(edge)[:-1] == 0


def window_removals(docs: DataFrame, width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 for every row of docs.

    A word goes if a window of ``width`` words that covers it also starts in a
    document with a smaller doc_id; windows are those of the input. Null text has
    no words; texts shorter than a window lose none; rows that repeat a doc_id
    don't remove from one another; a null doc_id neither removes nor loses;
    extra columns are not read; an empty table gives an empty result.
    """

    def digest(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, limit=SLICE):
            rows: tuple[list, ...] = ([], [], [])
            for text, spans in zip(bytes_of(part), part.column("__spans").to_pylist(), strict=True):
                words = text.split()
                keep = _kept(words, spans, width)
                left = words if keep is None else [words[i] for i in np.flatnonzero(keep)]
                for column, value in zip(rows, (len(words), len(words) - len(left), hashlib.sha256(b" ".join(left)).hexdigest()), strict=True):
                    column.append(value)
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), *map(pa.array, rows, (pa.int64(), pa.int64(), pa.string()))], ["doc_id", "n_words", "n_removed", "kept_sha256"])

    joined = _with_spans(ids_and_text(docs), width, gram).select("doc_id", "text", "__spans")
    return joined.mapInArrow(digest, "doc_id long, n_words long, n_removed long, kept_sha256 string")


_WORD = rb"[^ \t-\r]+"


def remove_repeated_windows(docs: DataFrame, width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """docs with the removed words cut out of ``text`` (white space between kept
    words stays as it was); all rows and columns stay, n_chars follows the text.

    Null, empty and short texts, repeated rows, null ids and an empty table are as in
    ``window_removals``; columns may have any other names.
    """
    import re

    word = re.compile(_WORD)

    def cut(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, limit=SLICE):
            texts: list[bytes | None] = part.column("text").cast(pa.binary()).to_pylist()
            for i, spans in enumerate(part.column("__spans").to_pylist()):
                if spans:
                    ends = [m.end() for m in word.finditer(texts[i])]
                    keep = _kept(ends, spans, width)
                    pieces = [texts[i][a:b] for a, b, k in zip([0, *ends], ends, keep, strict=False) if k]
                    texts[i] = b"".join([*pieces, texts[i][ends[-1] :]]).lstrip()
            at = part.schema.get_field_index("text")
            out = part.set_column(at, "text", pa.array(texts, pa.binary()).cast(pa.string()))
            yield out.select([n for n in out.schema.names if n != "__spans"])

    ship(docs.sparkSession)
    names = docs.columns
    inner = [n if n in ("doc_id", "text") else f"x{i}" for i, n in enumerate(names)]  # no clash with columns of this module
    own = docs.toDF(*inner).withColumn("doc_id", F.col("doc_id").cast("long"))
    joined = _with_spans(own, width, gram).select(*inner, "__spans")
    done = joined.mapInArrow(cut, own.schema).toDF(*names).withColumn("doc_id", F.col("doc_id").cast(docs.schema["doc_id"].dataType))
    return done.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in names else done


def op10_window_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return window_removals(documents(spark, sf_dir))
