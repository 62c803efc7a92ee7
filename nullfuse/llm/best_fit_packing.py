"""Best-fit packing of documents into sequences of a fixed number of tokens.

Tokens are counted once. The plan needs only how many pieces have each length
(at most ``capacity`` numbers), so it is made on the driver whatever the corpus
size, and every piece then finds its place from its rank among equal lengths.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import documents, ids_and_text, materialize, slices, texts_of
from .tokens import ByteIds, tokenizer_path

CAPACITY = 1024
END_ID = 2
#: Pieces that one task ranks at a time, about.
RANKED_TOGETHER = 20_000


def token_pieces(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, folder: str | None = None) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: each document's ids and the end id;
    a longer one is cut into full pieces after a first piece of the remainder.
    Null text counts as empty and gives the end id alone."""
    end = end_id.to_bytes(4, "little")

    def cut(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = ByteIds(tokenizer_path("byte_bpe_50k.json", folder), tokenizer_path("byte_bpe_50k.tiktoken", folder))
        for part in slices(batches):
            rows: tuple[list, ...] = ([], [], [], [], [])
            for doc_id, ids in zip(part.column("doc_id").to_pylist(), encoder.encode(texts_of(part)), strict=True):
                ids += end
                total = len(ids) // 4
                starts = [0, *range(total % capacity or capacity, total, capacity), total]
                for piece, (a, b) in enumerate(zip(starts, starts[1:], strict=False)):
                    for column, value in zip(rows, (doc_id, piece, a, b - a, zlib.crc32(ids[4 * a : 4 * b])), strict=True):
                        column.append(value)
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(rows, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return ids_and_text(docs).mapInArrow(cut, "doc_id long, piece int, start long, length long, ids_crc32 long")


def packing_plan(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """Place ``counts[length]`` pieces: rows (length, first_rank, last_rank, first_sequence,
    per_sequence, first_offset); ranks and sequences count on together.

    Lengths above a third of the capacity pair first, the longest with the longest
    that still fits. Then shorter ones, longest first, go to the tightest gap.
    Equal bins are handled as one run of sequences, so the work depends on the
    number of lengths only.
    """
    left, used = dict(counts), defaultdict(int)
    plan: list[tuple[int, int, int, int, int, int]] = []
    gaps: dict[int, list[tuple[int, int]]] = defaultdict(list)
    opened = 0

    def place(length: int, first: int, bins: int, each: int, offset: int) -> None:
        plan.append((length, used[length], used[length] + bins * each - 1, first, each, offset))
        used[length] += bins * each
        left[length] -= bins * each

    large = sorted((n for n in left if 3 * n > capacity), reverse=True)
    for length in large:
        while left[length]:
            partner = next((n for n in large if left[n] and n <= capacity - length and (n != length or left[n] > 1)), None)
            if partner is None:
                bins, gap = left[length], capacity - length
                place(length, opened, bins, 1, 0)
            elif partner == length:
                bins, gap = left[length] // 2, capacity - 2 * length
                place(length, opened, bins, 2, 0)
            else:
                bins, gap = min(left[length], left[partner]), capacity - length - partner
                place(length, opened, bins, 1, 0)
                place(partner, opened, bins, 1, length)
            gaps[gap].append((opened, bins))
            opened += bins
    for length in sorted((n for n in left if 3 * n <= capacity), reverse=True):
        while left[length]:
            gap = min((g for g, runs in gaps.items() if g >= length and runs), default=None)
            if gap is None:
                bins = -(-left[length] // (capacity // length))
                gaps[capacity].append((opened, bins))
                opened += bins
                continue
            first, bins = gaps[gap].pop()
            each = min(gap // length, left[length])
            filled = min(bins, left[length] // each)
            place(length, first, filled, each, capacity - gap)
            gaps[gap - each * length].append((first, filled))
            if filled < bins:
                gaps[gap].append((first + filled, bins - filled))
    return plan


def pack(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, folder: str | None = None) -> DataFrame:
    """Places of all pieces: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    Equal pieces are told apart by rank only, so repeated rows and ties get places
    of their own; an empty table gives an empty result; extra columns are not read.
    Ranks within a length are counted in salted groups, so one length held by a
    third of all pieces is dealt over many tasks.
    """
    spark = docs.sparkSession
    pieces = materialize(token_pieces(docs, capacity, end_id, folder))
    salts = max(8, -(-pieces.count() // RANKED_TOGETHER))
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)))
    groups = salted.groupBy("length", "salt").agg(F.count("*").alias("n"))
    before = groups.select("length", "salt", (F.sum("n").over(Window.partitionBy("length").orderBy("salt")) - F.col("n")).alias("before"))
    counts = {r["length"]: r["n"] for r in groups.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most capacity rows
    plan = spark.createDataFrame(packing_plan(counts, capacity), "length long, first_rank long, last_rank long, first_sequence long, each long, first_offset long")
    ranked = salted.withColumn("within", F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "start", "ids_crc32")) - 1)
    ranked = ranked.join(before, ["length", "salt"]).withColumn("rank", F.col("before") + F.col("within"))
    step = F.col("rank") - F.col("first_rank")
    # the plan's size depends on the capacity alone
    placed = ranked.alias("r").join(F.broadcast(plan).alias("p"), (F.col("r.length") == F.col("p.length")) & F.col("rank").between(F.col("first_rank"), F.col("last_rank")))
    return placed.select(
        "doc_id", "piece", "start", F.col("r.length").alias("length"), "ids_crc32",
        (F.col("first_sequence") + F.floor(step / F.col("each"))).cast("long").alias("sequence_id"),
        (F.col("first_offset") + F.pmod(step, F.col("each")) * F.col("r.length")).cast("long").alias("offset"),
    )


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir))
