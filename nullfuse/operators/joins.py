"""Joins without an equality: points in ranges, overlapping intervals, first rows of a key.

A range stands under the one or two bins of its own size class that it touches, a
point under its bin of every class there is, so ranges of any length meet points by
an equality join. There are at most 64 classes; nothing is broadcast.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nullfuse.functions.tuples import of

_CLASS, _BIN = "__class", "__bin"


def _bin(value: Column, size: Column) -> Column:
    """Number of the bin of 2 ** size units that holds value, also below zero."""
    return F.call_function("shiftright", F.floor(value).cast("long"), size)


def range_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, keys: Sequence[str] = (), after_low: bool = False) -> DataFrame:
    """Every point with every range that holds it (low <= point <= high; low < point with ``after_low``).

    ``keys`` must be equal as well and come once; other names must differ. Numbers
    within the limits of a long; NULL or NaN on either side, and ranges that end before
    they begin, meet nothing; repeated rows meet as often as they occur.
    """
    clash = (set(points.columns) & set(ranges.columns)) - set(keys)
    if clash:
        raise ValueError(f"columns on both sides: {sorted(clash)}")
    whole = ranges.where((of(None, low) <= of(None, high)) & ~F.isnan(of(None, high).cast("double")))
    length = F.floor(of(None, high)).cast("long") - F.floor(of(None, low)).cast("long")
    sized = whole.withColumn(_CLASS, F.ceil(F.log2(length + 1.0)).cast("int"))
    first, last = (_bin(of(None, c), F.col(_CLASS)) for c in (low, high))
    under = sized.withColumn(_BIN, F.explode(F.array_distinct(F.array(first, last))))
    classes = [r[0] for r in sized.select(_CLASS).distinct().collect()]  # at most 64
    some = points.where(of(None, point).isNotNull() & ~F.isnan(of(None, point).cast("double")))
    held = some.withColumn(_CLASS, F.explode(F.array(*map(F.lit, sorted(classes))).cast("array<int>"))).withColumn(_BIN, _bin(of(None, point), F.col(_CLASS)))
    met = held.join(under, [*keys, _CLASS, _BIN])
    begins = of(None, low) < of(None, point) if after_low else of(None, low) <= of(None, point)
    return met.where(begins & (of(None, point) <= of(None, high))).drop(_CLASS, _BIN)


def overlap_join(a: DataFrame, b: DataFrame, a_span: tuple[str, str], b_span: tuple[str, str], keys: Sequence[str] = ()) -> DataFrame:
    """Every pair of closed intervals with a point in common, once: one of the two begins in the other.

    NULL, NaN and reversed intervals overlap nothing.
    """
    left, right = (x.where((of(None, s[0]) <= of(None, s[1])) & ~F.isnan(of(None, s[1]).cast("double"))) for x, s in ((a, a_span), (b, b_span)))
    names = [*keys, *(c for c in [*a.columns, *b.columns] if c not in keys)]
    begins_in_b = range_join(left, right, a_span[0], *b_span, keys=keys)
    begins_in_a = range_join(right, left, b_span[0], *a_span, keys=keys, after_low=True)
    return begins_in_b.select(names).unionByName(begins_in_a.select(names))


def lateral_first(left: DataFrame, right: DataFrame, keys: Sequence[str], order: Sequence[Column], k: int, outer: bool = False) -> DataFrame:
    """Every row of left with the first k rows of right that have its keys; ``outer`` keeps rows without any.

    Right rows are ranked and cut before they meet left ones; end ``order`` with a
    unique column where ties must not fall by chance.
    """
    ranked = right.withColumn("__rank", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("__rank") <= k)
    return left.join(ranked.drop("__rank"), list(keys), "left" if outer else "inner")


def asof_join(left: DataFrame, right: DataFrame, keys: Sequence[str], at: str, values: Sequence[str]) -> DataFrame:
    """Every row of left with ``values`` of the last right row of its keys at or before ``at``.

    Both sides are put into one order per key, so no pairs arise. NULL values are
    carried as they are; rows with NULL ``at`` find nothing. Of right rows at one
    time the greatest values count.
    """
    mine = left.select("*", F.lit(1).alias("__side"), F.lit(None).cast(right.select(F.struct(*values)).schema[0].dataType).alias("__v"))
    other = right.where(of(None, at).isNotNull()).select(*keys, at, F.lit(0).alias("__side"), F.struct(*values).alias("__v"))
    both = mine.unionByName(other, allowMissingColumns=True)
    w = Window.partitionBy(*keys).orderBy(of(None, at).asc_nulls_first(), "__side", "__v").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("__v", F.last("__v", ignorenulls=True).over(w)).where("__side = 1")
    return found.select(*left.columns, *(F.col(f"__v.`{v}`").alias(v) for v in values))
