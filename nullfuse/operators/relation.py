"""What every fusion operator does first: check columns, drop exact duplicates, add patterns."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DataType, MapType, StructType

from nullfuse.functions.tuples import mask_words

MASK = "__mask"
CARRY = "__carry"
NULLS = "__nulls"


class NotComparable(TypeError):
    """A fusion column has a type without equality."""


def _comparable(kind: DataType) -> bool:
    if isinstance(kind, MapType) or kind.typeName() == "variant":
        return False
    if isinstance(kind, ArrayType):
        return _comparable(kind.elementType)
    if isinstance(kind, StructType):
        return all(_comparable(f.dataType) for f in kind.fields)
    return True


def fusion_columns(df: DataFrame, cols: Sequence[str] | None, within: Sequence[str], carry: Sequence[str]) -> list[str]:
    """The compared columns: those given, or all that are neither carried nor in ``within``."""
    chosen = list(cols) if cols is not None else [c for c in df.columns if c not in {*within, *carry}]
    missing = [c for c in [*chosen, *within] if c not in df.columns]
    if missing or not chosen:
        raise ValueError(f"no such columns: {missing}" if missing else "no columns to compare")
    for c in chosen:
        if not _comparable(df.schema[c].dataType):
            raise NotComparable(f"column {c}: {df.schema[c].dataType.simpleString()} can't be compared")
    return chosen


def prepared(df: DataFrame, cols: Sequence[str], within: Sequence[str], lineage: str | None, dedupe: bool) -> DataFrame:
    """within, cols, __carry (other columns as a struct), pattern words and __nulls; without exact duplicates if asked.

    Of duplicates the least other columns stay, or with ``lineage`` the sorted ids of all.
    """
    others = [c for c in df.columns if c not in {*cols, *within}]
    if lineage:
        others = [lineage]
    carry = F.struct(*(F.col(f"`{c}`") for c in others)) if others else F.lit(None)
    if dedupe:
        keys = [F.col(f"`{c}`") for c in [*within, *cols]]
        if lineage:
            df = df.groupBy(*keys).agg(F.struct(F.array_sort(F.collect_set(F.col(f"`{lineage}`"))).alias(lineage)).alias(CARRY))
        elif others:
            df = df.groupBy(*keys).agg(F.min(carry).alias(CARRY))
        else:
            df = df.select(*keys).distinct().withColumn(CARRY, F.lit(None))
    else:
        if lineage:
            carry = F.struct(F.array(F.col(f"`{lineage}`")).alias(lineage))
        df = df.select(*(F.col(f"`{c}`") for c in [*within, *cols]), carry.alias(CARRY))
    words = mask_words(cols)
    df = df.withColumns({f"{MASK}{i}": w for i, w in enumerate(words)})
    present = sum((F.bit_count(F.col(f"{MASK}{i}")) for i in range(1, len(words))), F.bit_count(F.col(f"{MASK}0")))
    return df.withColumn(NULLS, F.lit(len(cols)) - present)


def finished(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    """Back to named columns, the carried ones unpacked."""
    carried = [f.name for f in df.schema[CARRY].dataType.fields] if isinstance(df.schema[CARRY].dataType, StructType) else []
    return df.select(*(F.col(f"`{CARRY}`.`{c}`").alias(c) if c in carried else F.col(f"`{c}`") for c in columns if c in carried or c in df.columns))


def words_of(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c.startswith(MASK)]
