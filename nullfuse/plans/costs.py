"""Profiles, partition costs in tuple comparisons, and descriptions of relations."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nullfuse.functions.tuples import null_mask, null_pattern, of


@dataclass(frozen=True)
class ColumnProfile:
    """What the choice of a column needs; ``n_distinct`` and ``max_frequency`` leave NULL out."""

    name: str
    n: int
    n_distinct: int
    n_null: int
    max_frequency: int

    @property
    def is_key(self) -> bool:
        return self.n_null == 0 and self.n_distinct == self.n

    @property
    def partitions(self) -> int:
        """Partitions including that of NULLs, if there is one."""
        return self.n_distinct + (self.n_null > 0)

    @property
    def peak(self) -> int:
        """Largest partition, NULL counted as a value."""
        return max(self.max_frequency, self.n_null)


def profile(df: DataFrame, cols: Sequence[str]) -> dict[str, ColumnProfile]:
    """Exact profiles of all columns: two aggregations over (column, value) pairs."""
    totals = df.agg(F.count("*").alias("n"), *(F.count_if(of(None, c).isNull()).alias(f"z{i}") for i, c in enumerate(cols))).first()
    pairs = F.explode(F.array(*(F.struct(F.lit(i).alias("i"), F.xxhash64(of(None, c)).alias("h"), F.hash(of(None, c)).alias("g"), of(None, c).isNull().alias("z")) for i, c in enumerate(cols))))
    found = df.select(pairs.alias("x")).where("not x.z").groupBy("x.i", "x.h", "x.g").agg(F.count("*").alias("n")).groupBy("i").agg(F.count("*").alias("d"), F.max("n").alias("f")).collect()
    held = {r["i"]: r for r in found}
    return {c: ColumnProfile(c, totals["n"], held[i]["d"] if i in held else 0, totals[f"z{i}"], held[i]["f"] if i in held else 0) for i, c in enumerate(cols)}


def column_profiles(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """profile() as a DataFrame."""
    rows = [(p.name, p.n, p.n_distinct, p.n_null, p.max_frequency) for p in profile(df, cols).values()]
    return df.sparkSession.createDataFrame(rows, "name string, n long, n_distinct long, n_null long, max_frequency long")


def partition_cost(df: DataFrame, cols: Sequence[str], by: Sequence[str], within: Sequence[str] = ()) -> DataFrame:
    """One row null_term, within_term, cross_term, total: comparisons of a partitioning with
    pairwise methods inside. A partition of s tuples costs s (s - 1); a partition with
    NULLs meets each one that has its values and more. Sizes are those before removal.
    """
    tuples = df.select(*within, *cols).distinct()
    sizes = tuples.groupBy(*within, *by).agg(F.count("*").alias("s"))
    mask = null_mask(by)
    sizes = sizes.withColumn("m", mask)
    full = (1 << len(by)) - 1
    inner = sizes.agg(
        F.coalesce(F.sum(F.when(F.col("m") == 0, F.col("s") * (F.col("s") - 1))), F.lit(0)).cast("long").alias("null_term"),
        F.coalesce(F.sum(F.when(F.col("m") != 0, F.col("s") * (F.col("s") - 1))), F.lit(0)).cast("long").alias("within_term"),
    )
    cuts = F.filter(F.sequence(F.lit(0), F.lit(full)), lambda d: (d.bitwiseAND(F.col("m")) == d) & (d != F.col("m")))
    under = sizes.select(*within, "s", *by, F.explode(cuts).alias("k"))
    under = under.select(*within, "k", *(F.when(F.col("k").bitwiseAND(F.lit(1 << i)) != 0, of(None, c)).alias(c) for i, c in enumerate(by)), "s")
    under = under.groupBy(*within, "k", *by).agg(F.sum("s").alias("big"))
    small = sizes.where(F.col("m") != full).alias("t")
    on = [of("t", c).eqNullSafe(of("u", c)) for c in [*within, *by]]
    met = small.join(under.alias("u"), [F.col("t.m") == F.col("u.k"), *on]).agg(F.coalesce(F.sum(F.col("t.s") * F.col("u.big")), F.lit(0)).cast("long").alias("cross_term"))
    return inner.join(met, F.lit(True)).withColumn("total", F.col("null_term") + F.col("within_term") + F.col("cross_term"))


def enumerate_partitions(df: DataFrame, cols: Sequence[str], k: int) -> DataFrame:
    """(columns, total) for all choices of k columns; columns joined by +.

    One pass over the tuples: each stands under every choice, cut down to its columns,
    and what follows is counted from the sizes of these groups.
    """
    if len(cols) > 12:
        raise ValueError("choices of more than 12 columns are too many to list")
    chosen = {sum(1 << i for i in c): "+".join(cols[i] for i in c) for c in combinations(range(len(cols)), k)}

    def cut(by: str) -> list[Column]:
        return [F.when(F.col(by).bitwiseAND(F.lit(1 << i)) != 0, of(None, c)).alias(c) for i, c in enumerate(cols)]

    tuples = df.select(*cols).distinct().withColumn("__k", F.explode(F.array(*map(F.lit, chosen))))
    sizes = tuples.select("__k", *cut("__k")).groupBy("__k", *cols).agg(F.count("*").alias("__s")).withColumn("__m", null_mask(cols))
    inside = sizes.groupBy("__k").agg(F.sum(F.col("__s") * (F.col("__s") - 1)).alias("inside"))
    lower = F.filter(F.sequence(F.lit(0), F.lit((1 << len(cols)) - 1)), lambda x: (x.bitwiseAND(F.col("__m")) == x) & (x != F.col("__m")))
    under = sizes.withColumn("__d", F.explode(lower)).select("__k", "__d", "__s", *cut("__d")).groupBy("__k", "__d", *cols).agg(F.sum("__s").alias("__big"))
    small = sizes.where("__m <> __k").alias("t")
    on = [F.col("t.__k") == F.col("u.__k"), F.col("t.__m") == F.col("u.__d"), *(of("t", c).eqNullSafe(of("u", c)) for c in cols)]
    across = small.join(under.alias("u"), on).groupBy(F.col("t.__k").alias("__k")).agg(F.sum(F.col("t.__s") * F.col("u.__big")).alias("across"))
    names = F.create_map(*(x for key, name in chosen.items() for x in (F.lit(key), F.lit(name))))
    return inside.join(across, "__k", "left").select(names[F.col("__k")].alias("columns"), (F.col("inside") + F.coalesce("across", F.lit(0))).cast("long").alias("total"))


def describe_relation(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """One row: n_rows (distinct), n_columns, null_share, n_kept, subsumed_share."""
    from nullfuse.operators.subsumption import remove_subsumed

    t = df.select(*cols).distinct()
    nulls = sum((of(None, c).isNull().cast("long") for c in cols), F.lit(0).cast("long"))
    whole = t.agg(F.count("*").alias("n_rows"), F.sum(nulls).alias("z"))
    kept = remove_subsumed(t, cols, method="pivot").agg(F.count("*").alias("n_kept"))
    return whole.join(kept, F.lit(True)).select(
        "n_rows", F.lit(len(cols)).cast("long").alias("n_columns"), (F.col("z") / (F.col("n_rows") * len(cols))).alias("null_share"), "n_kept",
        ((F.col("n_rows") - F.col("n_kept")) / F.col("n_rows")).alias("subsumed_share"),
    )


def partition_histogram(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """Per column: n_partitions without that of NULLs, null_size, peak (of the others)."""
    rows = [(p.name, p.n_distinct, p.n_null, p.max_frequency) for p in profile(df.select(*cols).distinct(), cols).values()]
    return df.sparkSession.createDataFrame(rows, "column string, n_partitions long, null_size long, peak long")


def pattern_stats(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """pattern, n_rows, n_above: tuples of each NULL pattern, and of those with all of its columns and more."""
    counts = df.select(*cols).distinct().withColumn("m", null_mask(cols)).withColumn("pattern", null_pattern(cols)).groupBy("m", "pattern").agg(F.count("*").alias("n_rows"))
    a, b = counts.alias("a"), counts.alias("b")
    above = a.join(b, (F.col("a.m").bitwiseAND(F.col("b.m")) == F.col("a.m")) & (F.col("a.m") != F.col("b.m")), "left")
    return above.groupBy("a.pattern", "a.n_rows").agg(F.coalesce(F.sum("b.n_rows"), F.lit(0)).cast("long").alias("n_above"))


def comparisons(df: DataFrame, cols: Sequence[str], by: Sequence[str] = ()) -> int:
    """Pairs that a pairwise method compares at most: all, or those of a partitioning."""
    if by:
        return partition_cost(df, cols, by).first()["total"]
    n = df.select(*cols).distinct().count()
    return n * (n - 1)


def time_median(run: Callable[[], DataFrame], runs: int = 5) -> float:
    """Median wall seconds of computing all rows of run()."""
    taken = []
    for _ in range(runs):
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        taken.append(time.perf_counter() - began)
    return statistics.median(taken)


def compare_methods(df: DataFrame, cols: Sequence[str], methods: dict[str, dict], runs: int = 3, baseline: str | None = None) -> list[dict]:
    """Rows method, seconds, speed_up (over ``baseline``, else the first) of ways to call remove_subsumed."""
    from nullfuse.operators.subsumption import remove_subsumed

    seconds = {name: time_median(lambda o=options: remove_subsumed(df, cols, **o), runs) for name, options in methods.items()}
    base = seconds[baseline or next(iter(seconds))]
    return [{"method": name, "seconds": s, "speed_up": base / s} for name, s in seconds.items()]
