"""The experiment workloads: each yields rows of measurements.

Generated relations are repeated by key offset to the size asked for. Methods that
compare all pairs only run up to ``PAIRWISE`` rows.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nullfuse.operators.subsumption import remove_subsumed
from nullfuse.plans import costs, planner
from nullfuse.sources.fixtures import FIXTURES, Fixture, generated, load, select
from nullfuse.storage import materialize

PAIRWISE = 20_000
RUNS = 3


def _relation(spark: SparkSession, sf_dir: str, f: Fixture, rows: int | None = None) -> DataFrame:
    """The fixture's tuples, written once; about ``rows`` of them by a sample of keys."""
    df = select(spark, sf_dir, f.sql)
    if rows and f.key:
        n = df.count()
        if n > rows:
            df = df.where(F.pmod(F.xxhash64(f.key), F.lit(1_000_000)) < int(1e6 * rows / n))
    return materialize(df)


def _timed(df: DataFrame, cols: list[str], experiment: str, runs: int = RUNS, **what: object) -> dict:
    options = what.pop("options")
    seconds = costs.time_median(lambda: remove_subsumed(df, cols, **options), runs)
    return {"experiment": experiment, **what, "rows": df.count(), "seconds": round(seconds, 3)}


def compare_sizes(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (10_000, 100_000, 1_000_000, 5_000_000), methods: Sequence[str] = (), runs: int = RUNS) -> Iterator[dict]:
    """Methods (all, or those named) against size; generated, two fifths NULL, 5 % subsumed, partitioned by the real-world id."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").count()
    ways = {
        "partition_simple": {"method": "partition", "partition_by": ["k"]}, "partition_null_pattern": {"method": "partition", "partition_by": ["k"], "inner": "null_pattern"},
        "null_pattern": {"method": "null_pattern"}, "pivot": {"method": "pivot"}, "auto": {}, "simple": {"method": "simple"}, "sql_not_exists": {"method": "sql_not_exists"},
    }
    for size in sizes:
        f = generated(0.462, 526, replicas=max(1, -(-size // orders)))
        df = _relation(spark, sf_dir, f, size)
        for name, options in ways.items():
            if (methods and name not in methods) or (name in ("simple", "sql_not_exists") and size > PAIRWISE):
                continue
            yield _timed(df, list(f.cols), "sizes", runs, method=name, options=options)
        if methods and "ordered" not in methods:
            continue
        # the ordered form needs patterns in a chain: those of a rollup of the same tuples
        chain = materialize(df.rollup(*f.cols[:4]).agg(F.count("*").alias("n")).drop("n").distinct())
        yield _timed(chain, list(f.cols[:4]), "sizes_of_a_rollup", runs, method="ordered", options={"method": "ordered"})


def partition_columns(spark: SparkSession, sf_dir: str) -> Iterator[dict]:
    """Partitioning by each column of generated and extracted relations, with its cost."""
    for name in ("gen2_cols", "docs_meta"):
        cols = list(FIXTURES[name].cols)
        df = materialize(load(spark, sf_dir, name).select(cols).distinct())
        found = costs.profile(df, cols)
        for c in cols:
            total = costs.partition_cost(df, cols, [c]).first()["total"]
            told = {"relation": name, "column": c, "n_distinct": found[c].n_distinct, "n_null": found[c].n_null, "comparisons": total}
            for leg in ("survivors", "pivot"):
                yield _timed(df, cols, "partition_column", **told, null_leg=leg, options={"method": "partition", "partition_by": [c], "null_leg": leg})


def shares(spark: SparkSession, sf_dir: str) -> Iterator[dict]:
    """More subsumed tuples, and more NULLs."""
    for name in ("gen2_1", "gen2_5", "gen2_10", "gen1_5"):
        f = FIXTURES[name]
        df = _relation(spark, sf_dir, f)
        for method, options in {"partition_simple": {"method": "partition", "partition_by": ["k"]}, "partition_null_pattern": {"method": "partition", "partition_by": ["k"], "inner": "null_pattern"}, "null_pattern": {"method": "null_pattern"}}.items():
            yield _timed(df, list(f.cols), "shares", relation=name, method=method, options=options)


def widths(spark: SparkSession, sf_dir: str) -> Iterator[dict]:
    """6, 20 and 40 columns."""
    for name in ("gen2_5", "gen2_wide20", "gen2_wide40"):
        f = FIXTURES[name]
        df = _relation(spark, sf_dir, f)
        for method, options in {"partition_simple": {"method": "partition", "partition_by": ["k"]}, "auto": {}, "sql_not_exists": {"method": "sql_not_exists"}}.items():
            if method == "sql_not_exists":
                df = _relation(spark, sf_dir, f, PAIRWISE)
            yield _timed(df, list(f.cols), "widths", relation=name, columns=len(f.cols), method=method, options=options)


def extracted(spark: SparkSession, sf_dir: str) -> Iterator[dict]:
    """Stand-ins for real data at a quarter, half and all of their keys."""
    for name in ("wide_union", "crm1", "crm2", "crm3", "docs_meta", "pages_meta", "star_27"):
        f = FIXTURES[name]
        whole = load(spark, sf_dir, name)
        for part in (0.25, 0.5, 1.0):
            df = materialize(whole.where(F.pmod(F.xxhash64(*f.cols), F.lit(1000)) < int(1000 * part)))
            key = f.key or "o_orderkey"
            for method, options in {"partition_simple": {"method": "partition", "partition_by": [key]}, "null_pattern": {"method": "null_pattern"}}.items():
                yield _timed(df, list(f.cols), "extracted", relation=name, part=part, method=method, options=options)


def many_columns(spark: SparkSession, sf_dir: str) -> Iterator[dict]:
    """Comparisons of all column choices against the greedy one."""
    cols = list(FIXTURES["docs_meta"].cols)
    df = materialize(load(spark, sf_dir, "docs_meta").select(cols).distinct())
    found = costs.profile(df, cols)
    for k in range(1, len(cols) + 1):
        totals = {r["columns"]: r["total"] for r in costs.enumerate_partitions(df, cols, k).collect()}
        chosen = set(planner.greedy_columns(found, k))
        own = next(v for by, v in totals.items() if set(by.split("+")) == chosen)
        best = min(totals.values())
        yield {"experiment": "many_columns", "k": k, "best": best, "worst": max(totals.values()), "average": sum(totals.values()) / len(totals), "greedy": own, "ratio": round(own / max(best, 1), 3)}


EXPERIMENTS = {f.__name__: f for f in (many_columns, partition_columns, shares, widths, extracted, compare_sizes)}


def run_all(spark: SparkSession, sf_dir: str, names: Sequence[str] = ()) -> Iterator[dict]:
    """All workloads, or those named."""
    for name in names or EXPERIMENTS:
        yield from EXPERIMENTS[name](spark, sf_dir)
