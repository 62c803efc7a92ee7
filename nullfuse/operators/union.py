"""Outer union, minimum union and its rewriting by sources, and outer joins built on it."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nullfuse.functions.tuples import of
from nullfuse.operators.relation import NULLS, finished, fusion_columns, prepared
from nullfuse.operators.subsumption import _pivot_anti, remove_subsumed


def outer_union(*dfs: DataFrame, rename: Sequence[Mapping[str, str]] | None = None, tag: str | None = None, distinct: bool = True) -> DataFrame:
    """All tuples over the union of the schemas, missing columns NULL; columns of one
    name mean the same. ``rename`` maps each source's names first, ``tag`` adds its number."""
    if not dfs:
        raise ValueError("no relations")
    named = [d.withColumnsRenamed(dict(r)) for d, r in zip(dfs, rename or [{}] * len(dfs), strict=True)]
    if tag:
        named = [d.withColumn(tag, F.lit(i)) for i, d in enumerate(named)]
    out = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), named)
    return out.distinct() if distinct else out


def remove_subsumed_across(a: DataFrame, b: DataFrame, cols: Sequence[str] | None = None, within: Sequence[str] = ()) -> DataFrame:
    """Outer union of two relations that hold no subsumed tuples themselves, without those
    that a tuple of the other source subsumes.

    Only a tuple without a value in its private columns can be a victim; a tuple that
    both sources hold stays once. A source without private columns can subsume a
    tuple of equal common values only if it has a further value.
    """
    names = list(dict.fromkeys([*a.columns, *b.columns]))
    left, right = outer_union(a, b.limit(0), distinct=False).select(names), outer_union(b, a.limit(0), distinct=False).select(names)
    chosen = fusion_columns(left, cols, within, ())
    x, y = prepared(left, chosen, within, None, True), prepared(right, chosen, within, None, True)
    private_a = [c for c in chosen if c not in b.columns]
    private_b = [c for c in chosen if c not in a.columns]

    def candidates(t: DataFrame, private: list[str]) -> tuple[DataFrame, DataFrame]:
        bare = reduce(lambda p, q: p & q, (of(None, c).isNull() for c in private), F.lit(True))
        return t.where(bare), t.where(~bare)

    bare_x, rest_x = candidates(x, private_a)
    bare_y, rest_y = candidates(y, private_b)
    kept_x = _pivot_anti(bare_x, y, chosen, list(within)).unionByName(rest_x)
    kept_y = _pivot_anti(bare_y, x, chosen, list(within)).unionByName(rest_y)
    keys = [*within, *chosen]
    return finished(kept_x.unionByName(kept_y), names).dropDuplicates(keys)


def minimum_union(*dfs: DataFrame, method: str = "auto", strategy: str = "direct", within: Sequence[str] = (), **options: object) -> DataFrame:
    """Outer union without subsumed tuples, from one source or several.

    ``strategy`` push removes them in each source first, then across sources; direct
    does it on the union. Both give the same rows.
    """
    if strategy == "direct":
        return remove_subsumed(outer_union(*dfs), method=method, within=within, **options)
    if strategy != "push":
        raise ValueError("strategy is direct or push")
    reduced = [remove_subsumed(d, method=method, within=within, **options) for d in dfs]
    return reduce(lambda a, b: remove_subsumed_across(a, b, within=within), reduced)


def full_outer_via_minunion(a: DataFrame, b: DataFrame, on: Sequence[str], method: str = "auto") -> DataFrame:
    """The full outer join of relations without subsumed tuples and NULL keys, as the
    minimum union of the inner join and both sides."""
    return minimum_union(a.join(b, list(on)), a, b, method=method)


def optional(a: DataFrame, b: DataFrame, on: Sequence[str], method: str = "auto") -> DataFrame:
    """a with what b has for it, if anything: minimum union of the inner join and a."""
    return minimum_union(a.join(b, list(on)), a, method=method)


def conflicts(df: DataFrame, within: Sequence[str], cols: Sequence[str] | None = None) -> DataFrame:
    """Per object and column the number of different values, where more than one: these neither operator resolves."""
    chosen = fusion_columns(df, cols, within, ())
    counts = df.groupBy(*within).agg(*(F.count_distinct(of(None, c)).alias(f"n{i}") for i, c in enumerate(chosen)))
    long = F.explode(F.array(*(F.struct(F.lit(c).alias("column"), F.col(f"n{i}").alias("n_values")) for i, c in enumerate(chosen))))
    return counts.select(*within, long.alias("x")).select(*within, "x.*").where("n_values > 1")


def null_if_blank(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """Blank strings to NULL: otherwise they are values."""
    return df.withColumns({c: F.when(F.trim(of(None, c)) != "", of(None, c)) for c in cols})


def most_informative(df: DataFrame, within: Sequence[str], cols: Sequence[str], k: int = 1) -> DataFrame:
    """The k tuples with fewest NULLs of each object; ties by the columns' order."""
    from pyspark.sql import Window

    from nullfuse.functions.tuples import null_count

    rank = F.row_number().over(Window.partitionBy(*within).orderBy(null_count(cols), *(of(None, c).asc_nulls_last() for c in cols)))
    return df.withColumn(NULLS, rank).where(F.col(NULLS) <= k).drop(NULLS)


def resolve(df: DataFrame, within: Sequence[str], how: Mapping[str, str], latest_by: str | None = None) -> DataFrame:
    """One tuple per object, each column by its rule: first, max, min, vote (most frequent,
    ties to the smaller), longest, latest (by ``latest_by``), concat (sorted distinct values)."""

    def rule(c: str, name: str) -> Column:
        x = of(None, c)
        if name == "latest":
            if not latest_by:
                raise ValueError("latest needs latest_by")
            return F.max_by(x, F.when(x.isNotNull(), F.struct(of(None, latest_by), x)))
        forms = {
            "first": lambda: F.min(x), "max": lambda: F.max(x), "min": lambda: F.min(x), "vote": lambda: F.mode(x, True),
            "longest": lambda: F.max_by(x, F.when(x.isNotNull(), F.struct(F.length(x.cast("string")), x))),
            "concat": lambda: F.array_join(F.array_sort(F.collect_set(x.cast("string"))), "|"),
        }
        return forms[name]()

    return df.groupBy(*within).agg(*(rule(c, name).alias(c) for c, name in how.items()))
