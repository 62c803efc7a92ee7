"""Predicates as small trees, and the test whether a removal may pass them.

A predicate is monotone in information if it stays true when NULLs are filled in:
then any subsumer of a row that passes passes too, and the filter commutes with
the removal. Comparisons are; asking for a NULL is not.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

OPERATORS = ("=", "<>", "<", "<=", ">", ">=")


@dataclass(frozen=True)
class Predicate:
    def column(self) -> Column:
        raise NotImplementedError

    def columns(self) -> set[str]:
        raise NotImplementedError


@dataclass(frozen=True)
class Compare(Predicate):
    """left op right; left is a column, right a column (``right_column``) or a constant."""

    left: str
    op: str
    right: object
    right_column: bool = False

    def __post_init__(self) -> None:
        if self.op not in OPERATORS:
            raise ValueError(f"operator is one of {OPERATORS}")

    def column(self) -> Column:
        x, y = F.col(self.left), F.col(str(self.right)) if self.right_column else F.lit(self.right)
        return {"=": x == y, "<>": x != y, "<": x < y, "<=": x <= y, ">": x > y, ">=": x >= y}[self.op]

    def columns(self) -> set[str]:
        return {self.left, *([str(self.right)] if self.right_column else [])}


@dataclass(frozen=True)
class OneOf(Predicate):
    left: str
    values: tuple

    def column(self) -> Column:
        return F.col(self.left).isin(*self.values)

    def columns(self) -> set[str]:
        return {self.left}


@dataclass(frozen=True)
class Like(Predicate):
    left: str
    pattern: str

    def column(self) -> Column:
        return F.col(self.left).like(self.pattern)

    def columns(self) -> set[str]:
        return {self.left}


@dataclass(frozen=True)
class Between(Predicate):
    left: str
    low: object
    high: object

    def column(self) -> Column:
        return F.col(self.left).between(F.lit(self.low), F.lit(self.high))

    def columns(self) -> set[str]:
        return {self.left}


@dataclass(frozen=True)
class HasValue(Predicate):
    left: str

    def column(self) -> Column:
        return F.col(self.left).isNotNull()

    def columns(self) -> set[str]:
        return {self.left}


@dataclass(frozen=True)
class IsMissing(Predicate):
    left: str

    def column(self) -> Column:
        return F.col(self.left).isNull()

    def columns(self) -> set[str]:
        return {self.left}


@dataclass(frozen=True)
class Sql(Predicate):
    """Any SQL condition over the named columns; nothing is assumed of it."""

    text: str
    reads: tuple[str, ...]

    def column(self) -> Column:
        return F.expr(self.text)

    def columns(self) -> set[str]:
        return set(self.reads)


@dataclass(frozen=True)
class All(Predicate):
    parts: tuple[Predicate, ...]

    def column(self) -> Column:
        out = self.parts[0].column()
        for p in self.parts[1:]:
            out = out & p.column()
        return out

    def columns(self) -> set[str]:
        return set().union(*(p.columns() for p in self.parts))


@dataclass(frozen=True)
class AnyOf(Predicate):
    parts: tuple[Predicate, ...]

    def column(self) -> Column:
        out = self.parts[0].column()
        for p in self.parts[1:]:
            out = out | p.column()
        return out

    def columns(self) -> set[str]:
        return set().union(*(p.columns() for p in self.parts))


@dataclass(frozen=True)
class Not(Predicate):
    part: Predicate

    def column(self) -> Column:
        return ~self.part.column()

    def columns(self) -> set[str]:
        return self.part.columns()


def _strict(p: Predicate) -> bool:
    """Built of comparisons alone: neither it nor its negation looks at NULLs."""
    if isinstance(p, (All, AnyOf)):
        return all(map(_strict, p.parts))
    return _strict(p.part) if isinstance(p, Not) else isinstance(p, (Compare, OneOf, Like, Between))


def is_monotone(p: Predicate, never_null: Iterable[str] = ()) -> bool:
    """True if filling NULLs in never turns p from true to anything else. Unknown forms are refused."""
    if p.columns() <= set(never_null):
        return True
    if isinstance(p, (All, AnyOf)):
        return all(is_monotone(x, never_null) for x in p.parts)
    if isinstance(p, Not):
        return _strict(p.part)
    return isinstance(p, (Compare, OneOf, Like, Between, HasValue))


def conjunction(parts: Sequence[Predicate]) -> Predicate:
    return parts[0] if len(parts) == 1 else All(tuple(parts))
