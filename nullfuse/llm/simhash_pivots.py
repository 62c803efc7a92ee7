"""SimHash near-duplicates with pivot distance tables.

Every fingerprint has a table of Hamming distances to reference fingerprints
(pivots). Pivots come in families: a reference, and the same with one block of
bits turned over. What the distances of a family differ by depends on that block
alone, so fingerprints that are a few bits apart have the same differences on
most blocks: those bring candidates together. By the triangle inequality no
coordinate of two tables differs by more than the fingerprints do; that discards
candidates, and the survivors are compared in full.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nullfuse.operators.components import connected_components

from .common import bytes_of, documents, ids_and_text, materialize, slices
from .words import mixed

SEED = 42
#: References; each gives a pivot of its own and one for each block.
REFERENCES = 8
#: Members of a block group that meet in pairs; larger groups link through midpoints.
PAIRED = 64
BLOCKS = 4
_ONES = np.uint64(0x0101010101010101)


def shingle_hashes(text: bytes, words: int) -> list[int]:
    """XXH64 of the word shingles of a text, A-Z in lower case; of the whole sequence if it is shorter."""
    w = text.lower().split()
    if not w:
        return []
    shingles = map(b" ".join, zip(*(w[i:] for i in range(words)), strict=False)) if len(w) > words else [b" ".join(w)]
    return [xxhash.xxh64_intdigest(s, SEED) for s in shingles]


def simhash(hashes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """One 64-bit fingerprint for each run of hashes: bits set in over half of them; zero for none."""
    out = np.zeros(len(sizes), np.uint64)
    some = np.flatnonzero(sizes)
    if not len(some):
        return out
    sizes = sizes[some]
    blocks = -(-sizes // 255)  # so many additions fit the eight counters packed in a word
    block_of = np.cumsum(blocks) - blocks
    start = np.repeat(np.cumsum(sizes) - sizes - 255 * block_of, blocks) + 255 * np.arange(blocks.sum())
    bits = np.zeros(len(some), np.uint64)
    for j in range(8):
        lanes = np.add.reduceat((hashes >> np.uint64(j)) & _ONES, start).view(np.uint8).reshape(-1, 8)
        counts = np.add.reduceat(lanes.astype(np.int64), block_of, axis=0)
        for k in range(8):
            bits |= (2 * counts[:, k] > sizes).astype(np.uint64) << np.uint64(8 * k + j)
    out[some] = bits
    return out


def _hashed(part: pa.RecordBatch, words: int) -> tuple[np.ndarray, np.ndarray]:
    held = [np.array(shingle_hashes(t, words), np.uint64) for t in bytes_of(part)]
    return np.concatenate([*held, np.zeros(0, np.uint64)]), np.fromiter(map(len, held), np.int64, len(held))


def fingerprints(docs: DataFrame, words: int = 3) -> DataFrame:
    """doc_id, fp: the fingerprint as a signed 64-bit number."""

    def own(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(simhash(*_hashed(part, words)).view(np.int64))], ["doc_id", "fp"])

    return ids_and_text(docs).mapInArrow(own, "doc_id long, fp long")


def references(n: int = REFERENCES) -> list[int]:
    """Reference fingerprints from a fixed rule."""
    return [xxhash.xxh64_intdigest(f"pivot {i}", SEED) for i in range(n)]


def pivots(blocks: int = BLOCKS) -> list[int]:
    """Each reference, followed by the same with one block of bits turned over, as signed numbers."""
    width = 64 // blocks
    turned = [0, *(((1 << width) - 1) << (b * width) for b in range(blocks))]
    return [(r ^ t) - (1 << 64 if (r ^ t) >> 63 else 0) for r in references() for t in turned]


def _apart(x: Column | str, y: Column | str) -> Column:
    return F.bit_count(F.col(x).bitwiseXOR(F.col(y)) if isinstance(x, str) else x.bitwiseXOR(y))


def pivot_tables(fps: DataFrame, blocks: int = BLOCKS, carry: Iterable[str] = ()) -> DataFrame:
    """fp, carried columns, d: the distances to all pivots."""
    return fps.select("fp", *carry, F.array(*(_apart(F.col("fp"), F.lit(p)).cast("byte") for p in pivots(blocks))).alias("d"))


def pivot_keys(d: str, max_bits: int, blocks: int) -> Column:
    """The keys of a table of distances, one for each choice of blocks."""
    each = blocks + 1
    chosen = enumerate(combinations(range(blocks), blocks - max_bits))
    return F.array(*(F.xxhash64(F.lit(i), *(F.col(d)[r * each + 1 + b] - F.col(d)[r * each] for b in some for r in range(REFERENCES))) for i, some in chosen))


def pivot_bound(x: str, y: str, blocks: int) -> Column:
    """Bits that two fingerprints differ in at least, by their tables: what a family's distances
    to one block differ by is no more than the block's differing bits, so the blocks add up."""
    each = blocks + 1
    turn = lambda t, r, b: F.col(t)[r * each + 1 + b].cast("int") - F.col(t)[r * each]
    parts = [F.greatest(*(F.abs(turn(x, r, b) - turn(y, r, b)) for r in range(REFERENCES))) for b in range(blocks)]
    return F.ceil(sum(parts[1:], parts[0]) / 2)


def met_by_pivots(fps: DataFrame, max_bits: int, blocks: int) -> DataFrame:
    """fp, d, key, n for every key that n > 1 of the distinct values of ``fps.fp`` have.

    A key joins the distance differences of ``blocks - max_bits`` blocks over all
    references; ``max_bits`` changed bits leave one such choice of blocks untouched.
    """
    keyed = pivot_tables(fps, blocks).select("fp", "d", F.explode(F.array_distinct(pivot_keys("d", max_bits, blocks))).alias("key"))
    shared = keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    return keyed.join(shared, "key")


def _pairs(met: DataFrame, max_bits: int) -> tuple[DataFrame, Column, Column]:
    """Candidates x, y of the groups, whether their tables are near, and whether they are."""
    x, y = met.alias("x"), met.alias("y")
    near = F.greatest(*(F.abs(F.col("x.d")[i] - F.col("y.d")[i]) for i in range(REFERENCES * (BLOCKS + 1)))) <= max_bits
    return x.join(y, (F.col("x.key") == F.col("y.key")) & (F.col("x.fp") < F.col("y.fp"))), near, _apart("x.fp", "y.fp") <= max_bits


def discards(fps: DataFrame, max_bits: int = 2, paired: int = PAIRED) -> DataFrame:
    """One row: how many pairs of distinct fingerprints there are, meet by pivot keys (a pair once
    for each key), pass the tables' largest difference, and are verified."""
    distinct = fps.select("fp").distinct()
    pairs, near, exact = _pairs(met_by_pivots(distinct, max_bits, BLOCKS).where(F.col("n") <= paired), max_bits)
    total = distinct.agg((F.count("*") * (F.count("*") - 1) / 2).cast("long").alias("pairs"))
    return total.crossJoin(pairs.agg(F.count("*").alias("met"), F.count_if(near).alias("near"), F.count_if(near & exact).alias("linked")))  # one row each


def linked(fps: DataFrame, max_bits: int = 2, blocks: int = BLOCKS, paired: int = PAIRED) -> DataFrame:
    """Edges (a, b) that connect exactly what pairs of distinct values of ``fps.fp``
    at most ``max_bits`` (0 to 2) apart connect.

    Candidates meet by pivot keys. In groups of up to ``paired`` the distance tables and
    then the full distance decide on pairs. In larger groups pairs would grow with the
    square, so members name all values one changed bit away (none for max_bits 0):
    values at most two bits apart name a common one, and at most 65 name any.
    """
    if not 0 <= max_bits <= 2:
        raise ValueError("max_bits is 0, 1 or 2")
    met = materialize(met_by_pivots(fps, max_bits, blocks))
    every, near, exact = _pairs(met.where(F.col("n") <= paired), max_bits)
    pairs = every.where(near & exact).select(F.col("x.fp").alias("a"), F.col("y.fp").alias("b"))
    crowd = met.where(F.col("n") > paired).select("fp").distinct()
    ball = F.array(F.col("fp"), *(F.col("fp").bitwiseXOR(F.lit((1 << i) if i < 63 else -(1 << 63))) for i in range(64)))
    named = crowd.select("fp", F.explode(ball if max_bits else F.array("fp")).alias("middle")).groupBy("middle").agg(F.collect_set("fp").alias("near")).where(F.size("near") > 1)  # at most 65
    if max_bits == 1:  # a common neighbour may be two bits off: only a named member itself counts
        named = named.where(F.array_contains("near", F.col("middle")))
        stars = named.select(F.col("middle").alias("a"), F.explode("near").alias("b"))
    else:
        stars = named.select(F.array_min("near").alias("a"), F.explode("near").alias("b"))
    return pairs.union(stars.where("a <> b"))


def similar_components(docs: DataFrame, words: int = 3, max_bits: int = 2) -> DataFrame:
    """doc_id, fingerprint (16 hexadecimal digits), component_id for every row of docs.

    Null and blank text has fingerprint zero, linked like any other; fewer words
    than a shingle count as one; equal texts and repeated rows share a component;
    a null doc_id gets a component but never names one, unless it has nothing else;
    an empty table gives an empty result; extra columns are not read.
    """
    each = materialize(fingerprints(docs, words))
    distinct = each.groupBy("fp").agg(F.min("doc_id").alias("least"))
    distinct = materialize(distinct)
    roots = connected_components(linked(distinct.select("fp"), max_bits))
    rooted = distinct.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    named = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    return each.join(rooted.join(named, "root").select("fp", "component_id"), "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


# ---- near-duplicates of long shingles: wide fingerprints, exact verification

LANES = 8
#: Keys of a document, and least hashes that a key joins: pairs at similarity 0.8 share a key
#: with a chance of 1 - (1 - 0.8 ** 5) ** 14 = 0.996, whatever the size of the corpus.
KEYS = 14
JOINED = 5
#: Standard deviations beyond its mean that the fingerprints' distance may be for a pair to be verified.
SLACK = 3.0
#: Members of a crowded bucket that one task compares; larger buckets meet by pairs of salted blocks.
BLOCK = 1024
_ODD = [xxhash.xxh64_intdigest(f"order {i}", SEED) | 1 for i in range(KEYS * JOINED)]


def _rate(similarity: float) -> float:
    """Share of equal bits of two SimHashes whose shingle sets have this Jaccard similarity."""
    return 1 - math.acos(2 * similarity / (1 + similarity)) / math.pi


def _most_bits(bits: int, similarity: float, slack: float) -> int:
    """Bits that two fingerprints of this similarity differ in, on average and so many standard deviations."""
    mean = bits * (1 - _rate(similarity))
    return int(mean + slack * math.sqrt(mean * _rate(similarity)))


def least_keys(hashes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """KEYS numbers for each run of hashes: each joins the least hashes under JOINED orders."""
    out = np.zeros((len(sizes), KEYS), np.uint64)
    some = np.flatnonzero(sizes)
    if len(some):
        start = (np.cumsum(sizes) - sizes)[some]
        for i, odd in enumerate(_ODD):
            least = np.minimum.reduceat(hashes * np.uint64(odd), start)
            out[some, i // JOINED] = mixed(out[some, i // JOINED] * np.uint64(_ODD[0]) + least + np.uint64(i))
    return out


def _lists(rows: np.ndarray) -> pa.Array:
    return pa.FixedSizeListArray.from_arrays(pa.array(rows.reshape(-1).view(np.int64)), rows.shape[1]).cast(pa.list_(pa.int64()))


def wide_fingerprints(docs: DataFrame, words: int) -> DataFrame:
    """doc_id, fp (LANES * 64 bits as an array), keys (KEYS numbers)."""
    turns = np.arange(LANES, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)

    def own(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, limit=1 << 20):
            hashes, sizes = _hashed(part, words)
            lanes = np.stack([simhash(mixed(hashes + turn), sizes) for turn in turns], axis=1)
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), _lists(np.ascontiguousarray(lanes)), _lists(least_keys(hashes, sizes))], ["doc_id", "fp", "keys"])

    return ids_and_text(docs).mapInArrow(own, "doc_id long, fp array<long>, keys array<long>")


def shingle_sets(docs: DataFrame, words: int) -> DataFrame:
    """doc_id, shingles: the distinct shingle hashes in order."""

    def own(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, limit=1 << 20):
            held = [np.unique(np.array(shingle_hashes(t, words), np.uint64)).view(np.int64) for t in bytes_of(part)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([np.sort(h) for h in held], pa.list_(pa.int64()))], ["doc_id", "shingles"])

    return ids_and_text(docs).mapInArrow(own, "doc_id long, shingles array<long>")


def jaccards(one: np.ndarray, others: list[np.ndarray]) -> np.ndarray:
    """Similarity of a set (sorted, without repeats) to each of the others."""
    sizes = np.fromiter(map(len, others), np.int64, len(others))
    flat = np.concatenate([*others, np.zeros(0, np.int64)])
    at = np.minimum(np.searchsorted(one, flat), max(len(one) - 1, 0))
    hits = np.append(0, np.cumsum(one[at] == flat)) if len(one) else np.zeros(len(flat) + 1, np.int64)
    ends = np.cumsum(sizes)
    common = hits[ends] - hits[ends - sizes]
    return common / np.maximum(len(one) + sizes - common, 1)


def spanning_links(ids: np.ndarray, lanes: np.ndarray, sets: list[np.ndarray], limit: int, similarity: float) -> tuple[np.ndarray, np.ndarray]:
    """Links (a, b) that connect exactly what all pairs connect whose fingerprints are at most
    ``limit`` bits apart and whose sets are at least this similar.

    A breadth-first walk: each row reached meets every row not yet reached.
    """
    a, b, left = [], [], np.arange(len(ids))
    queue: list[int] = []
    while len(left):
        if not queue:
            queue, left = [int(left[0])], left[1:]
        i = queue.pop()
        near = np.bitwise_count(lanes[left] ^ lanes[i]).sum(axis=1, dtype=np.int64) <= limit
        at = np.flatnonzero(near)
        near[at] = jaccards(sets[i], [sets[j] for j in left[at].tolist()]) >= similarity
        if near.any():
            reached = left[near]
            a.append(np.full(len(reached), ids[i]))
            b.append(ids[reached])
            queue += reached.tolist()
            left = left[~near]
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *a]), np.concatenate([none, *b])


def crowd_links(crowd: DataFrame, limit: int, similarity: float, block: int = BLOCK) -> DataFrame:
    """Links (a, b) within the buckets of ``crowd`` (key, n members, id, fp, shingles): all members meet.

    Members of a bucket of more than ``block`` are dealt into blocks, and every
    two blocks meet in a task of their own.
    """
    blocks = F.ceil(F.col("n") / block).cast("int")
    own = F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int")
    others = F.when(F.col("blocks") > 1, F.filter(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: o != F.col("own"))).otherwise(F.array(F.lit(0)))
    dealt = crowd.withColumn("blocks", blocks).withColumn("own", own).withColumn("other", F.explode(others))
    dealt = dealt.select("key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "id", "fp", "shingles")

    def meet(group: pa.Table) -> pa.Table:
        lanes = group.column("fp").combine_chunks().flatten().to_numpy(zero_copy_only=False).view(np.uint64).reshape(-1, LANES)
        shingles = group.column("shingles").combine_chunks()
        sets = np.split(shingles.flatten().to_numpy(zero_copy_only=False), np.cumsum(shingles.value_lengths().to_numpy())[:-1])
        return pa.table(dict(zip("ab", spanning_links(group.column("id").to_numpy(), lanes, sets, limit, similarity), strict=True)))

    return dealt.groupBy("key", "i", "j").applyInArrow(meet, "a long, b long")


def near_duplicates(docs: DataFrame, words: int = 5, similarity: float = 0.8, paired: int = PAIRED) -> DataFrame:
    """(doc_id, keeper): every document that belongs to the group of an earlier one.

    Documents meet where pivot distances of their fingerprints' first lane agree in a key,
    as in op3, or, as fingerprints of this similarity mostly are too far apart for that, where
    least shingle hashes do. All members of a bucket meet: as pairs in buckets of up to
    ``paired``, block by block in larger ones. Of pairs the pivot tables discard those that are
    too far apart for the similarity, wide fingerprints do so of what is left; the rest is
    linked if the exact similarity of the shingle sets is at least ``similarity``.
    Null and blank texts are alike; equal texts and repeated rows are one group; of
    different texts under one doc_id the least is compared; rows with a null doc_id take no part; an empty table gives an empty result; extra
    columns are not read.
    """
    limit, part = _most_bits(64 * LANES, similarity, SLACK), _most_bits(64, similarity, SLACK + 1)
    known = docs.where("doc_id is not null")
    each = materialize(wide_fingerprints(known, words))
    distinct = each.groupBy("fp").agg(F.min("doc_id").alias("id"), F.min("keys").alias("keys"))
    tables = pivot_tables(distinct.select(F.col("fp")[0].alias("fp"), F.struct("id", F.col("fp").alias("wide"), "keys").alias("own")), BLOCKS, ["own"])
    distinct = materialize(tables.select("own.id", F.col("own.wide").alias("fp"), "d", F.array_distinct(F.concat("own.keys", pivot_keys("d", 2, BLOCKS))).alias("keys")))
    keyed = distinct.select("id", F.explode("keys").alias("key"))
    sizes = materialize(keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1"))
    members = materialize(keyed.join(sizes, "key"))
    buckets = members.where(F.col("n") <= paired).groupBy("key").agg(F.collect_list("id").alias("m"))  # at most ``paired``
    pairs = F.flatten(F.transform("m", lambda x: F.transform(F.filter("m", lambda y: y > x), lambda y: F.struct(y.alias("id"), x.alias("low")))))
    met = buckets.select(F.explode(pairs).alias("p")).select("p.id", "p.low").distinct()
    x, y = distinct.select("id", F.col("fp").alias("x"), F.col("d").alias("dx")), distinct.select(F.col("id").alias("low"), F.col("fp").alias("y"), F.col("d").alias("dy"))
    apart = sum((F.bit_count(F.col("x")[i].bitwiseXOR(F.col("y")[i])) for i in range(1, LANES)), F.bit_count(F.col("x")[0].bitwiseXOR(F.col("y")[0])))
    close = materialize(met.join(x, "id").join(y, "low").where(pivot_bound("dx", "dy", BLOCKS) <= part).where(apart <= limit).select("id", "low"))
    crowd = members.where(F.col("n") > paired).select("key", "n", "id")
    asked = close.select("id").union(close.select("low")).union(crowd.select("id")).distinct()
    least = known.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(asked.select(F.col("id").alias("doc_id")), "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
    sets = materialize(shingle_sets(least, words).select(F.col("doc_id").alias("id"), "shingles"))
    common = F.size(F.array_intersect("u", "v"))
    alike = common >= similarity * (F.size("u") + F.size("v") - common)
    exact = close.join(sets.select("id", F.col("shingles").alias("u")), "id").join(sets.select(F.col("id").alias("low"), F.col("shingles").alias("v")), "low").where(alike)
    links = exact.select(F.col("id").alias("a"), F.col("low").alias("b"))
    links = links.union(crowd_links(crowd.join(distinct.select("id", "fp"), "id").join(sets, "id"), limit, similarity))
    roots = connected_components(links)
    named = each.join(distinct.select("fp", "id"), "fp").select("doc_id", "id")
    joined = named.join(roots.withColumnRenamed("node", "id"), "id", "left").select("doc_id", F.coalesce("root", "id").alias("keeper"))
    return joined.where(F.col("doc_id") != F.col("keeper")).distinct()


def keep_one_of_each(docs: DataFrame, words: int = 5, similarity: float = 0.8) -> DataFrame:
    """docs without those near an earlier one; the smallest doc_id of a group stays.
    Rows that share a doc_id go or stay together; a null doc_id stays."""
    return docs.join(near_duplicates(docs, words, similarity).select("doc_id"), "doc_id", "left_anti").select(docs.columns)


def op3_simhash_pivots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_components(documents(spark, sf_dir))
