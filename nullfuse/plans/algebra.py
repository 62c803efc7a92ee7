"""A small algebra above Catalyst: relations with removal of subsumed tuples, facts about
them, rewrite rules, and lowering to DataFrames."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nullfuse.operators.complement import merge_complements
from nullfuse.operators.subsumption import remove_subsumed
from nullfuse.operators.union import outer_union, remove_subsumed_across
from nullfuse.plans.predicates import Compare, HasValue, OneOf, Predicate, is_monotone


@dataclass(frozen=True)
class Node:
    def children(self) -> tuple[Node, ...]:
        return tuple(v for v in vars(self).values() if isinstance(v, Node))

    def columns(self) -> list[str]:
        return self.children()[0].columns()

    def never_null(self) -> set[str]:
        return self.children()[0].never_null()


@dataclass(frozen=True)
class Scan(Node):
    """A relation as a set, with what is known of it: columns without NULL, constant columns,
    and for a column a label of its domain (different labels never share a value)."""

    df: DataFrame
    not_null: frozenset[str] = frozenset()
    constant: frozenset[str] = frozenset()
    domains: tuple[tuple[str, str], ...] = ()

    def columns(self) -> list[str]:
        return self.df.columns

    def never_null(self) -> set[str]:
        return set(self.not_null)


@dataclass(frozen=True)
class Select(Node):
    child: Node
    where: Predicate

    def never_null(self) -> set[str]:
        own = self.where.columns() if isinstance(self.where, (Compare, OneOf, HasValue)) else set()
        return self.child.never_null() | own


@dataclass(frozen=True)
class Project(Node):
    child: Node
    names: tuple[str, ...]

    def columns(self) -> list[str]:
        return list(self.names)

    def never_null(self) -> set[str]:
        return self.child.never_null() & set(self.names)


@dataclass(frozen=True)
class OuterUnion(Node):
    left: Node
    right: Node

    def columns(self) -> list[str]:
        return list(dict.fromkeys([*self.left.columns(), *self.right.columns()]))

    def never_null(self) -> set[str]:
        return self.left.never_null() & self.right.never_null()


@dataclass(frozen=True)
class Beta(Node):
    """Removal of subsumed tuples; ``compare`` narrows the compared columns."""

    child: Node
    compare: tuple[str, ...] | None = None


@dataclass(frozen=True)
class BetaAcross(Node):
    """The same for the outer union of two relations without subsumed tuples of their own."""

    left: Node
    right: Node

    def columns(self) -> list[str]:
        return OuterUnion(self.left, self.right).columns()

    def never_null(self) -> set[str]:
        return OuterUnion(self.left, self.right).never_null()


@dataclass(frozen=True)
class Kappa(Node):
    child: Node


@dataclass(frozen=True)
class Product(Node):
    left: Node
    right: Node

    def columns(self) -> list[str]:
        return [*self.left.columns(), *self.right.columns()]

    def never_null(self) -> set[str]:
        return self.left.never_null() | self.right.never_null()


@dataclass(frozen=True)
class Join(Node):
    """Inner join on equal values of common columns."""

    left: Node
    right: Node
    on: tuple[str, ...]

    def columns(self) -> list[str]:
        return [*self.on, *(c for n in (self.left, self.right) for c in n.columns() if c not in self.on)]

    def never_null(self) -> set[str]:
        return self.left.never_null() | self.right.never_null() | set(self.on)


#: Aggregates that ignore NULLs and repeats: subsumed tuples never change them.
TOLERANT = frozenset({"max", "min", "count_distinct", "bool_and", "bool_or", "bit_and", "bit_or", "collect_set"})


@dataclass(frozen=True)
class Group(Node):
    """Aggregates (name, function, column) by keys; no keys: one row."""

    child: Node
    keys: tuple[str, ...]
    aggs: tuple[tuple[str, str, str], ...]

    def columns(self) -> list[str]:
        return [*self.keys, *(name for name, _, _ in self.aggs)]

    def never_null(self) -> set[str]:
        return self.child.never_null() & set(self.keys)

    def tolerant(self) -> bool:
        return all(f in TOLERANT for _, f, _ in self.aggs)


@dataclass(frozen=True)
class Sort(Node):
    child: Node
    by: tuple[str, ...]


@dataclass(frozen=True)
class Distinct(Node):
    child: Node


# ---- rules: each gives the rewritten node, or None where its guard fails


def _domains(node: Node) -> dict[str, str]:
    if isinstance(node, Scan):
        return dict(node.domains)
    return _domains(node.children()[0]) if isinstance(node, (Select, Project, Beta, Distinct, Sort)) else {}


def disjoint(a: Node, b: Node) -> bool:
    """No tuple of one can subsume one of the other: a common column without NULLs has other
    values, or each side has a column without NULLs that the other lacks."""
    x, y = _domains(a), _domains(b)
    if any(x[c] != y[c] for c in a.never_null() & b.never_null() if c in x and c in y):
        return True
    return bool(a.never_null() - set(b.columns())) and bool(b.never_null() - set(a.columns()))


def rule_01(n: Node) -> Node | None:
    """Removal over an outer union of disjoint sources: in each source alone."""
    if isinstance(n, Beta) and n.compare is None and isinstance(u := n.child, OuterUnion) and disjoint(u.left, u.right):
        return OuterUnion(Beta(u.left), Beta(u.right))
    return None


def rule_02(n: Node) -> Node | None:
    """Removal over an outer union: in each source, then across."""
    if isinstance(n, Beta) and n.compare is None and isinstance(u := n.child, OuterUnion):
        return BetaAcross(Beta(u.left), Beta(u.right))
    return None


def rule_04(n: Node) -> Node | None:
    """A monotone filter goes below the removal. (Rule 3: any other stays where it is.)"""
    if isinstance(n, Select) and isinstance(b := n.child, Beta) and is_monotone(n.where, b.never_null()):
        return replace(b, child=Select(b.child, n.where))
    return None


def rule_05(n: Node) -> Node | None:
    if isinstance(n, Beta) and n.compare is None and isinstance(p := n.child, Product):
        return Product(Beta(p.left), Beta(p.right))
    return None


def rule_06(n: Node) -> Node | None:
    """Inner equality joins; null-safe and outer joins are other nodes and stay."""
    if isinstance(n, Beta) and n.compare is None and isinstance(j := n.child, Join):
        return Join(Beta(j.left), Beta(j.right), j.on)
    return None


def rule_07(n: Node) -> Node | None:
    if isinstance(n, Group) and not n.keys and n.tolerant() and isinstance(b := n.child, Beta):
        return replace(n, child=b.child)
    return None


def rule_08(n: Node) -> Node | None:
    return n.child if isinstance(n, Beta) and isinstance(n.child, Group) and not n.child.keys else None


def rule_09(n: Node) -> Node | None:
    if isinstance(n, Group) and n.keys and n.tolerant() and isinstance(b := n.child, Beta) and set(n.keys) <= b.child.never_null():
        return replace(n, child=b.child)
    return None


def rule_10(n: Node) -> Node | None:
    if isinstance(n, Beta) and isinstance(g := n.child, Group) and g.keys and set(g.keys) <= g.child.never_null():
        return g
    return None


def rule_11(n: Node) -> Node | None:
    return n.child if isinstance(n, Beta) and isinstance(n.child, (Beta, BetaAcross)) else None


def rule_distinct(n: Node) -> Node | None:
    """The removal gives a set and takes one."""
    if isinstance(n, Distinct) and isinstance(n.child, (Beta, BetaAcross)):
        return n.child
    return replace(n, child=n.child.child) if isinstance(n, Beta) and isinstance(n.child, Distinct) else None


def rule_constant(n: Node) -> Node | None:
    """Columns that hold one value, never NULL, need no comparison."""
    if isinstance(n, Beta) and n.compare is None and isinstance(s := n.child, Scan) and (same := s.constant & s.not_null):
        left = tuple(c for c in s.columns() if c not in same)
        return replace(n, compare=left) if left else None
    return None


RULES: tuple[tuple[str, Callable[[Node], Node | None]], ...] = (
    ("11", rule_11), ("D", rule_distinct), ("07", rule_07), ("09", rule_09), ("08", rule_08), ("10", rule_10),
    ("04", rule_04), ("01", rule_01), ("02", rule_02), ("05", rule_05), ("06", rule_06), ("P", rule_constant),
)


def optimize(node: Node, rules: Sequence[str] | None = None, log: list[str] | None = None) -> Node:
    """Apply rules (default all) from the top down until none fires; names go to ``log``."""
    fired = True
    while fired:
        fired = False
        for name, rule in RULES:
            if (rules is None or name in rules) and (new := rule(node)) is not None:
                node, fired = new, True
                if log is not None:
                    log.append(name)
    changed = {k: optimize(v, rules, log) for k, v in vars(node).items() if isinstance(v, Node)}
    if not changed:
        return node
    new = replace(node, **changed)
    return optimize(new, rules, log) if any(new.__dict__[k] is not node.__dict__[k] and new.__dict__[k] != node.__dict__[k] for k in changed) else new


_FUNCTIONS: dict[str, Callable[[Column], Column]] = {
    "max": F.max, "min": F.min, "sum": F.sum, "avg": F.avg, "count": F.count, "count_distinct": F.count_distinct,
    "bool_and": F.bool_and, "bool_or": F.bool_or, "bit_and": F.bit_and, "bit_or": F.bit_or, "collect_set": F.collect_set,
}


def lower(node: Node, method: str = "auto") -> DataFrame:
    """The DataFrame of a tree; every relation is a set."""
    if isinstance(node, Scan):
        return node.df.distinct()
    if isinstance(node, (Beta, Kappa, Select, Project, Group, Sort, Distinct)):
        child = lower(node.child, method)
    else:
        left, right = lower(node.left, method), lower(node.right, method)
    if isinstance(node, Beta):
        if node.compare is None:
            return remove_subsumed(child, method=method)
        return remove_subsumed(child, list(node.compare), carry=[c for c in child.columns if c not in node.compare], method=method)
    if isinstance(node, Kappa):
        return merge_complements(child)
    if isinstance(node, Select):
        return child.where(node.where.column())
    if isinstance(node, Project):
        return child.select(*node.names).distinct()
    if isinstance(node, Group):
        aggs = [_FUNCTIONS[f](F.col(c)).alias(name) for name, f, c in node.aggs]
        return child.groupBy(*node.keys).agg(*aggs)
    if isinstance(node, Sort):
        return child.orderBy(*node.by)
    if isinstance(node, Distinct):
        return child.distinct()
    if isinstance(node, OuterUnion):
        return outer_union(left, right)
    if isinstance(node, BetaAcross):
        return remove_subsumed_across(left, right)
    if isinstance(node, Product):
        return left.crossJoin(right)
    if isinstance(node, Join):
        return left.join(right, list(node.on))
    raise TypeError(f"no lowering for {type(node).__name__}")


@dataclass(frozen=True)
class Relation:
    """Fluent front end: builds a tree, rewrites it, and gives the DataFrame."""

    node: Node
    log: list[str] = field(default_factory=list)

    @staticmethod
    def of(df: DataFrame, not_null: Sequence[str] = (), constant: Sequence[str] = (), domains: dict[str, str] | None = None) -> Relation:
        return Relation(Scan(df, frozenset(not_null), frozenset(constant), tuple(sorted((domains or {}).items()))))

    def beta(self) -> Relation:
        return Relation(Beta(self.node))

    def kappa(self) -> Relation:
        return Relation(Kappa(self.node))

    def where(self, p: Predicate) -> Relation:
        return Relation(Select(self.node, p))

    def project(self, *names: str) -> Relation:
        return Relation(Project(self.node, names))

    def outer_union(self, other: Relation) -> Relation:
        return Relation(OuterUnion(self.node, other.node))

    def minimum_union(self, other: Relation) -> Relation:
        return self.outer_union(other).beta()

    def complement_union(self, other: Relation) -> Relation:
        return self.outer_union(other).kappa()

    def product(self, other: Relation) -> Relation:
        return Relation(Product(self.node, other.node))

    def join(self, other: Relation, *on: str) -> Relation:
        return Relation(Join(self.node, other.node, on))

    def group(self, keys: Sequence[str], **aggs: tuple[str, str]) -> Relation:
        return Relation(Group(self.node, tuple(keys), tuple((name, f, c) for name, (f, c) in aggs.items())))

    def sort(self, *by: str) -> Relation:
        return Relation(Sort(self.node, by))

    def distinct(self) -> Relation:
        return Relation(Distinct(self.node))

    def optimized(self, rules: Sequence[str] | None = None) -> Relation:
        log: list[str] = []
        return Relation(optimize(self.node, rules, log), log)

    def explain_rules(self) -> str:
        return "rules: " + (", ".join(self.optimized().log) or "none")

    def to_df(self, optimized: bool = True, method: str = "auto") -> DataFrame:
        return lower((self.optimized() if optimized else self).node, method)
