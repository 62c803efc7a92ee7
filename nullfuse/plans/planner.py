"""Choice of a method and of partitioning columns from profiles."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nullfuse.functions.tuples import of
from nullfuse.plans.costs import ColumnProfile

#: Rows with one value of a column up to which it works like a key.
PSEUDO_KEY_ROWS = 1000
#: Emitted rows per input row that the pattern method may have.
EMISSIONS = 24
#: Distinct patterns that the driver looks at.
PATTERNS = 2000


@dataclass(frozen=True)
class Plan:
    method: str
    partition_by: list[str] = field(default_factory=list)
    inner: str = "simple"
    reason: str = ""


def choose_partition_column(profiles: Mapping[str, ColumnProfile], null_is_value: bool = True) -> str:
    """A key, else the best column without NULLs, else the best of all; best has the
    fewest distinct values times highest frequency, ties by the smaller peak, then name."""
    every = list(profiles.values())
    keys = [p for p in every if p.is_key]
    if keys:
        return min(p.name for p in keys)
    whole = [p for p in every if p.n_null == 0] or every
    return min(whole, key=lambda p: ((p.n_distinct * (p.peak if null_is_value else p.max_frequency)), p.peak, p.name)).name


def greedy_score(p: ColumnProfile, score: str = "full") -> float:
    """Estimated comparisons of partitioning by one column, values evenly spread: inside
    partitions, inside that of NULLs, and across. ``printed`` counts each NULL tuple
    against every partition once, ``full`` against every tuple in them."""
    if p.is_key:
        return 0.0
    d, z = p.partitions, p.n_null
    known = p.n - z
    each = known / p.n_distinct if p.n_distinct else 0.0
    across = d * z if score == "printed" else known * z
    return z * max(z - 1, 0) + p.n_distinct * each * max(each - 1, 0) + across


def greedy_columns(profiles: Mapping[str, ColumnProfile], k: int, score: str = "full") -> list[str]:
    """The k columns of least score, each judged alone."""
    return [p.name for p in sorted(profiles.values(), key=lambda p: (greedy_score(p, score), p.name))[:k]]


def choose_method(t: DataFrame, cols: Sequence[str], within: Sequence[str] = ()) -> Plan:
    """Key: nothing to do. Pseudo-key: partition by it. Else the pattern method where
    patterns are few and cheap, else the pivot method. ``t`` is a prepared relation."""
    from nullfuse.operators.subsumption import pattern_counts

    shares = t.agg(F.count("*").alias("n"), *(F.count_if(of(None, c).isNull()).alias(f"z{i}") for i, c in enumerate(cols)), *(F.approx_count_distinct(of(None, c), 0.02).alias(f"d{i}") for i, c in enumerate(cols))).first()
    n = shares["n"]
    if not n:
        return Plan("key", reason="no rows")
    whole = [(shares[f"d{i}"], c) for i, c in enumerate(cols) if not shares[f"z{i}"]]
    if whole:
        d, best = max(whole, key=lambda x: x[0])
        if d * PSEUDO_KEY_ROWS >= n:
            peak = t.groupBy(best).count().agg(F.max("count")).first()[0]
            if peak == 1:
                return Plan("key", reason=f"{best} is a key: no tuple subsumes another")
            if peak <= PSEUDO_KEY_ROWS:
                return Plan("partition", [best], "simple", f"{best} has no NULL and at most {peak} rows a value")
    if len(cols) <= 62:
        found = pattern_counts(t).limit(PATTERNS + 1).collect()
        if len(found) <= PATTERNS:
            masks = [(r["__mask0"], r["n"]) for r in found]
            emitted = sum(size * sum(1 for low, _ in masks if low & high == low and low != high) for high, size in masks)
            if emitted <= EMISSIONS * n:
                return Plan("null_pattern", reason=f"{len(masks)} patterns, {emitted} rows emitted")
    return Plan("pivot", reason="no pseudo-key, and too many patterns")
