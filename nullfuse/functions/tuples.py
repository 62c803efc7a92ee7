"""Relations between two tuples, and NULL patterns, as column expressions.

A tuple is the set of its non-NULL (column, value) pairs. NULL means unknown, NaN
is a value equal to itself, and a tuple's pattern has bit i set if column i holds
a value. Patterns of more than 62 columns take several words.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = 62


def _all(parts: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a & b, parts, F.lit(True))


def _any(parts: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a | b, parts, F.lit(False))


def of(alias: str | None, name: str) -> Column:
    return F.col(f"`{alias}`.`{name}`") if alias else F.col(f"`{name}`")


def null_count(cols: Sequence[str], alias: str | None = None) -> Column:
    """Number of NULLs among cols."""
    return reduce(lambda a, b: a + b, (of(alias, c).isNull().cast("int") for c in cols), F.lit(0))


def mask_words(cols: Sequence[str], alias: str | None = None) -> list[Column]:
    """The pattern as bigint words of WORD bits each."""
    return [
        reduce(lambda a, b: a.bitwiseOR(b), (F.when(of(alias, c).isNotNull(), F.lit(1 << i)).otherwise(F.lit(0)).cast("bigint") for i, c in enumerate(cols[at : at + WORD])))
        for at in range(0, max(len(cols), 1), WORD)
    ]


def null_mask(cols: Sequence[str], alias: str | None = None) -> Column:
    """The pattern as one bigint, bit i for column i."""
    if len(cols) > WORD:
        raise ValueError(f"more than {WORD} columns: use mask_words")
    return mask_words(cols, alias)[0]


def null_pattern(cols: Sequence[str], alias: str | None = None) -> Column:
    """The pattern as a string of 0 and 1 in column order."""
    return F.concat(*(F.when(of(alias, c).isNull(), "0").otherwise("1") for c in cols))


def pattern_below(child: Column, parent: Column) -> Column:
    """The parent's pattern has every bit of the child's, and more."""
    return (child.bitwiseAND(parent) == child) & (child != parent)


def covers(cols: Sequence[str], big: str, small: str) -> Column:
    """Every value of small is in big (equal tuples cover one another)."""
    return _all([of(small, c).isNull() | F.coalesce(of(small, c) == of(big, c), F.lit(False)) for c in cols])


def subsumes(cols: Sequence[str], big: str = "u", small: str = "t") -> Column:
    """big holds every value of small, and more: strict, so equal tuples don't subsume one another."""
    return covers(cols, big, small) & (null_count(cols, big) < null_count(cols, small))


def same_tuple(cols: Sequence[str], a: str = "a", b: str = "b") -> Column:
    return _all([of(a, c).eqNullSafe(of(b, c)) for c in cols])


def compatible(cols: Sequence[str], a: str = "a", b: str = "b") -> Column:
    """No column has two different values."""
    return _all([of(a, c).isNull() | of(b, c).isNull() | (of(a, c) == of(b, c)) for c in cols])


def complements(cols: Sequence[str], a: str = "a", b: str = "b") -> Column:
    """Compatible, a value in common, and neither holds all of the other."""
    both = _any([of(a, c).isNotNull() & of(b, c).isNotNull() for c in cols])
    only_a = _any([of(a, c).isNotNull() & of(b, c).isNull() for c in cols])
    only_b = _any([of(a, c).isNull() & of(b, c).isNotNull() for c in cols])
    return compatible(cols, a, b) & both & only_a & only_b


def merge_columns(cols: Sequence[str]) -> list[Column]:
    """Aggregates that merge compatible tuples: a column's only value, if any."""
    return [F.max(of(None, c)).alias(c) for c in cols]
