"""Nearest neighbours by a blocked matrix join with int8 tiles.

Vectors are scaled to 127 and rounded. For a query q and a candidate c the
product of the rounded vectors differs from the true one by at most
``e_q |c| + |q'| e_c``, where e is the length of the rounding error and q' the
rounded query. A candidate whose product plus this bound stays under a query's
k-th best so far can't enter; the rest is recomputed in double precision and
merged by heaps. The result is exact.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nullfuse.shipping import ship

K = 20
#: Rows of a candidate block and of a query block.
ROWS = 4096
QUERY_ROWS = 2048
#: Queries that a task holds at a time, about.
STRIP = 16_384
TILE = 1024


def usable(vectors: DataFrame) -> DataFrame:
    """(vec_id, v): vectors as doubles, without those that are null, empty, zero or hold null or non-finite components."""
    v = F.transform("embedding", lambda x: x.cast("double"))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).where("vec_id is not null and v is not null and size(v) > 0")
    finite = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return rows.where(finite & F.exists("v", lambda x: x != 0))


def _blocks(rows: DataFrame, per_block: int) -> DataFrame:
    """Vectors packed in rows of bytes: block, ids, dims, data. A block is what one batch of a task holds."""

    def packed(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, per_block):
                part = batch.slice(at, per_block)
                lists = part.column("v")
                sizes = np.asarray(lists.value_lengths())
                ids = part.column("vec_id").to_numpy(zero_copy_only=False)
                flat, ends = np.asarray(lists.flatten()), np.cumsum(sizes)
                for dims in np.unique(sizes):  # vectors of other lengths have no product
                    own = np.flatnonzero(sizes == dims)
                    data = np.stack([flat[ends[i] - dims : ends[i]] for i in own])
                    yield pa.RecordBatch.from_arrays([pa.array([ids[own].tobytes()]), pa.array([int(dims)], pa.int32()), pa.array([data.tobytes()])], ["ids", "dims", "data"])

    return rows.mapInArrow(packed, "ids binary, dims int, data binary")


def _rounded(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """int8 rows, their scales, lengths of the rounding errors and of the rounded rows."""
    scale = np.abs(x).max(1) / 127
    scale[scale == 0] = 1
    q = np.rint(x / scale[:, None]).astype(np.int8)
    back = q * scale[:, None]
    return q, scale, np.sqrt(((x - back) ** 2).sum(1)), np.sqrt((back**2).sum(1))


def exact_products(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Inner products of row pairs in double precision, summed in component order."""
    total = np.zeros(len(x))
    for d in range(x.shape[1]):
        total += x[:, d] * y[:, d]
    return total


class Nearest:
    """The k nearest of each query of a block; candidate blocks may come in any order."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, k: int):
        self.ids, self.x, self.k = ids, x, k
        self.q, self.scale, self.error, self.length = _rounded(x)
        self.heaps: list[list[tuple[float, int]]] = [[] for _ in ids]
        self.floor = np.full(len(ids), -np.inf)

    def offer(self, ids: np.ndarray, y: np.ndarray) -> None:
        for at in range(0, len(ids), TILE):
            self._tile(ids[at : at + TILE], y[at : at + TILE])

    def _tile(self, ids: np.ndarray, y: np.ndarray) -> None:
        c, scale, error, _ = _rounded(y)
        length = np.sqrt((y**2).sum(1))
        # products of int8 rows are whole numbers that float32 holds exactly up to 1040 components
        kind = np.float32 if y.shape[1] <= 1040 else np.float64
        product = (self.q.astype(kind) @ c.T.astype(kind)) * self.scale[:, None] * scale[None, :]
        bound = self.error[:, None] * length[None, :] + self.length[:, None] * error[None, :] + 1e-9 * (1 + self.length[:, None] * length[None, :])
        if len(ids) > self.k:  # at least k candidates of this tile reach the k-th lower bound
            low = np.partition(np.where(self.ids[:, None] == ids[None, :], -np.inf, product - bound), -self.k, axis=1)[:, -self.k]
            floor = np.maximum(self.floor, low)
        else:
            floor = self.floor
        row, col = np.nonzero((product + bound >= floor[:, None]) & (self.ids[:, None] != ids[None, :]))
        score = np.concatenate([exact_products(self.x[row[i : i + 200_000]], y[col[i : i + 200_000]]) for i in range(0, len(row), 200_000)] or [np.zeros(0)])
        for i, s, j in zip(row.tolist(), score.tolist(), (-ids[col]).tolist(), strict=True):
            heap = self.heaps[i]
            if len(heap) < self.k:
                heapq.heappush(heap, (s, j))
            elif (s, j) > heap[0]:
                heapq.heapreplace(heap, (s, j))
        self.floor = np.array([h[0][0] if len(h) == self.k else -np.inf for h in self.heaps])

    def rows(self) -> list[pa.Array]:
        held = [(q, -j, s) for q, heap in zip(self.ids.tolist(), self.heaps, strict=True) for s, j in heap]
        return [pa.array([r[i] for r in held], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.float64()))]


def nearest(queries: DataFrame, vectors: DataFrame, k: int = K, lists: int | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: the k largest inner products of every query.

    Candidates are all usable rows but those with the query's own vec_id; equal
    scores rank by smaller vec_id; fewer candidates give fewer rows; vectors of
    another length than a query's are no candidates; no query gives an empty
    result. Strips of queries meet groups of candidate blocks by key; a
    group keeps k rows a query, so what is merged per query are k rows a group.
    """
    spark = vectors.sparkSession
    ship(spark)
    asked = usable(queries)
    strips = max(1, -(-asked.count() // STRIP))
    groups = lists or max(8, spark.sparkContext.defaultParallelism * 2)

    def every(n: int) -> Column:
        return F.explode(F.sequence(F.lit(0), F.lit(n - 1)))

    kinds = ("strip", "g", "query", "ids", "dims", "data")
    own = _blocks(usable(vectors), ROWS).select("*", F.pmod(F.xxhash64("ids"), F.lit(groups)).cast("int").alias("g"), F.lit(False).alias("query"), every(strips).alias("strip"))
    asked = _blocks(asked, QUERY_ROWS).select("*", F.pmod(F.xxhash64("ids"), F.lit(strips)).cast("int").alias("strip"), F.lit(True).alias("query"), every(groups).alias("g"))

    def tiles(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state: list[Nearest] = []
        group = None

        def done() -> Iterator[pa.RecordBatch]:
            for block in state:
                yield pa.RecordBatch.from_arrays(block.rows(), ["query_id", "vec_id", "score"])

        for batch in batches:
            for strip, g, is_query, ids, dims, data in zip(*(batch.column(c).to_pylist() for c in kinds), strict=True):
                if (strip, g) != group:
                    yield from done()
                    state, group = [], (strip, g)
                ids, x = np.frombuffer(ids, np.int64), np.frombuffer(data).reshape(-1, dims)
                if is_query:
                    state.append(Nearest(ids, x, k))
                else:
                    for block in state:
                        if block.x.shape[1] == dims:
                            block.offer(ids, x)
        yield from done()

    # a group's query blocks sort before its candidate blocks
    met = own.select(*kinds).union(asked.select(*kinds)).repartition(strips * groups, "strip", "g").sortWithinPartitions("strip", "g", F.col("query").desc())
    found = met.mapInArrow(tiles, "query_id long, vec_id long, score double")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op9_block_matrix_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return nearest(vectors.where("vec_id % 20 = 0"), vectors)


#: The same by all products; DuckDB sums them in component order as well.
ORACLE = """
WITH v AS (
  SELECT CAST(vec_id AS BIGINT) AS vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings
), u AS (
  SELECT * FROM v WHERE v IS NOT NULL AND len(v) > 0
    AND len(list_filter(v, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(v, lambda x: x <> 0)) > 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.v, c.v) AS score
  FROM u q JOIN u c ON q.vec_id <> c.vec_id WHERE q.vec_id % 20 = 0
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 20
"""
