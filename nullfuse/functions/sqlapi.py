"""SQL surface: temporary functions and table functions.

Table functions take ``TABLE(t) PARTITION BY key``: a partition is held by one
task, so partition by an object id. Whole relations go through remove_subsumed.
"""

from __future__ import annotations

from pyspark.sql import Row, SparkSession
from pyspark.sql.types import StructType
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from nullfuse.shipping import ship


class MaximalTuples:
    """Tuples of a partition that no other subsumes; duplicates once. ``keys`` columns of the
    table (the first ones, as many as the first argument says) are not compared."""

    def __init__(self) -> None:
        self.kept: dict[tuple, list[tuple]] = {}
        self.keys = 0

    @staticmethod
    def analyze(keys: AnalyzeArgument, rows: AnalyzeArgument) -> AnalyzeResult:
        if not isinstance(rows.dataType, StructType):
            raise ValueError("the second argument is a table")
        return AnalyzeResult(schema=rows.dataType)

    def eval(self, keys: int, row: Row) -> None:
        self.keys = keys
        own = tuple(row)
        group = self.kept.setdefault(own[:keys], [])
        body = own[keys:]
        if any(body == u or _below(body, u) for u in group):
            return
        group[:] = [u for u in group if not _below(u, body)] + [body]

    def terminate(self):
        for key, group in self.kept.items():
            for body in group:
                yield (*key, *body)


class MergedTuples:
    """Tuples of a partition with every maximal complementing set merged; the first ``keys``
    columns (as many as the first argument says) are not compared."""

    def __init__(self) -> None:
        self.groups: dict[tuple, list[tuple]] = {}

    @staticmethod
    def analyze(keys: AnalyzeArgument, rows: AnalyzeArgument) -> AnalyzeResult:
        return MaximalTuples.analyze(keys, rows)

    def eval(self, keys: int, row: Row) -> None:
        own = tuple(row)
        self.groups.setdefault(own[:keys], []).append(own[keys:])

    def terminate(self):
        from nullfuse.operators.complement import merge_tuples

        for key, group in self.groups.items():
            for body in merge_tuples(group):
                yield (*key, *body)


def _below(t: tuple, u: tuple) -> bool:
    return all(x is None or x == y for x, y in zip(t, u, strict=True)) and sum(x is None for x in u) < sum(x is None for x in t)


def register(spark: SparkSession) -> None:
    """SQL names: remove_subsumed and merge_complements (n_keys, TABLE(t) PARTITION BY k), subsumes(array, array),
    null_pattern(array), null_count(array), null_mask(array); arrays hold a tuple's values."""
    from pyspark.sql.functions import udtf

    ship(spark)
    spark.udtf.register("remove_subsumed", udtf(MaximalTuples))
    spark.udtf.register("merge_complements", udtf(MergedTuples))
    for text in (
        "null_count(t ARRAY<STRING>) RETURNS INT RETURN size(filter(t, x -> x IS NULL))",
        "null_pattern(t ARRAY<STRING>) RETURNS STRING RETURN array_join(transform(t, x -> CASE WHEN x IS NULL THEN '0' ELSE '1' END), '')",
        "null_mask(t ARRAY<STRING>) RETURNS BIGINT RETURN aggregate(transform(t, (x, i) -> CASE WHEN x IS NULL THEN 0L ELSE shiftleft(1L, i) END), 0L, (a, b) -> a | b)",
        "subsumes(u ARRAY<STRING>, t ARRAY<STRING>) RETURNS BOOLEAN RETURN forall(zip_with(t, u, (x, y) -> x IS NULL OR coalesce(x = y, false)), b -> b) AND size(filter(u, x -> x IS NULL)) < size(filter(t, x -> x IS NULL))",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
