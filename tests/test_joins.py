"""Joins without an equality against plain loops, and merging within windows."""

import random
import time

import pytest
from pyspark.sql import functions as F

from nullfuse.functions import sqlapi
from nullfuse.operators import complement, joins, subsumption
from nullfuse.streaming import windows
from tests.test_fusion import beta, kappa

N = None


def rows_of(df):
    return sorted(map(tuple, df.collect()), key=repr)


def spans(seed, n, most):
    rng = random.Random(seed)
    for i in range(n):
        low = rng.uniform(-60, 60)
        yield (i, rng.randint(0, 2), rng.choice([low, low, N, float("nan")]) if i % 5 == 0 else low, low + rng.choice([-1.0, 0.0, 0.5, 3.0, most]))


def test_range_join(spark):
    rng = random.Random(3)
    points = [(i, rng.choice([0, 1]), rng.choice([rng.uniform(-70, 70), N, float("nan"), 4.0])) for i in range(80)] * 2
    ranges = [*spans(4, 40, 500.0), (99, 0, 4.0, 4.0)]
    p, r = spark.createDataFrame(points, "p long, k int, x double"), spark.createDataFrame(ranges, "r long, k int, lo double, hi double")
    ok = [(a, b) for a in points for b in ranges if a[2] is not None and b[2] is not None and b[2] <= a[2] <= b[3]]
    assert rows_of(joins.range_join(p.drop("k"), r.drop("k"), "x", "lo", "hi").select("p", "r")) == sorted(((a[0], b[0]) for a, b in ok), key=repr)
    assert rows_of(joins.range_join(p, r, "x", "lo", "hi", ["k"]).select("p", "r")) == sorted(((a[0], b[0]) for a, b in ok if a[1] == b[1]), key=repr)
    assert joins.range_join(p.drop("k"), r.drop("k").limit(0), "x", "lo", "hi").count() == 0
    with pytest.raises(ValueError):
        joins.range_join(p, r, "x", "lo", "hi")


def test_ranges_of_any_length_stand_under_two_bins(spark):
    """A range as wide as a thousand million units makes no more rows than a narrow one."""
    r = spark.createDataFrame([(1, -(10**9), 10**9), (2, 5, 5)], "r long, lo long, hi long")
    p = spark.createDataFrame([(x,) for x in (-(10**9), 0, 5, 10**9, 10**9 + 1)], "x long")
    assert rows_of(joins.range_join(p, r, "x", "lo", "hi").select("r", "x")) == [(1, -(10**9)), (1, 0), (1, 10**9), (1, 5), (2, 5)]


def test_overlap_join(spark):
    a, b = list(spans(5, 30, 40.0)), list(spans(6, 30, 90.0))
    x = spark.createDataFrame(a, "a long, k int, a0 double, a1 double")
    y = spark.createDataFrame(b, "b long, k int, b0 double, b1 double")

    def meets(s, t):
        return s[2] is not None and t[2] is not None and s[2] <= s[3] and t[2] <= t[3] and s[2] <= t[3] and t[2] <= s[3]

    got = joins.overlap_join(x, y, ("a0", "a1"), ("b0", "b1"), ["k"]).select("a", "b")
    assert rows_of(got) == sorted(((s[0], t[0]) for s in a for t in b if s[1] == t[1] and meets(s, t)), key=repr)


def test_first_rows_and_last_before(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9), (3, N)], "k int, at int")
    right = spark.createDataFrame([(1, 2, "b"), (1, 5, "c"), (1, 5, "a"), (3, 1, "z"), (1, N, "n")], "k int, at int, v string")
    assert rows_of(joins.asof_join(left, right, ["k"], "at", ["v"])) == sorted([(1, 5, "c"), (1, 1, N), (2, 9, N), (3, N, N)], key=repr)
    got = joins.lateral_first(left.select("k").distinct(), right.where("at is not null"), ["k"], [F.asc("at"), F.asc("v")], 2, outer=True)
    assert rows_of(got.select("k", "v")) == sorted([(1, "b"), (1, "a"), (2, N), (3, "z")], key=repr)


def test_merging_a_group_in_memory(spark):
    rng = random.Random(8)
    for _ in range(60):
        rows = [tuple(rng.choice([N, 0, 1]) for _ in range(4)) for _ in range(rng.randint(1, 8))]
        assert set(complement.merge_tuples(rows)) == kappa(rows)
    nan = float("nan")
    assert len(complement.merge_tuples([(nan, 1, N), (nan, N, 2)])) == 1
    sqlapi.register(spark)
    spark.createDataFrame([(1, "a", "b", N), (1, "a", N, "c"), (2, "a", N, N)], "k int, x string, y string, z string").createOrReplaceTempView("g")
    assert rows_of(spark.sql("SELECT * FROM merge_complements(1, TABLE(g) PARTITION BY k)")) == [(1, "a", "b", "c"), (2, "a", N, N)]


def test_an_object_larger_than_a_component(spark):
    """Many small components in one object: the object is too large to be held, its components aren't."""
    rows = [(1, f"v{i}", x, y) for i in range(9) for x, y in (("p", N), (N, "q"))]
    df = spark.createDataFrame(rows, "oid int, a string, b string, c string")
    assert rows_of(complement.merge_complements(df, within=["oid"], max_component=4)) == [(1, f"v{i}", "p", "q") for i in range(9)]


def test_hot_values_are_not_looked_up(spark, monkeypatch):
    rng = random.Random(2)
    rows = [(rng.choice([N, "h", "h", "i"]), rng.choice([N, "x", "x", "y"]), rng.choice([N, N, str(rng.randint(0, 40))])) for _ in range(300)]
    df = spark.createDataFrame(rows, "a string, b string, c string")
    want = sorted(beta(rows), key=repr)
    monkeypatch.setattr(subsumption, "HOT_ROWS", 5)
    monkeypatch.setattr(subsumption, "HOT_SHARE", 10)
    t = subsumption.prepared(df, ["a", "b", "c"], [], None, True)
    assert set(subsumption._hot_values(t, ["a", "b", "c"])) >= {"a", "b"}
    assert rows_of(subsumption.remove_subsumed(df, method="pivot")) == want
    monkeypatch.setattr(subsumption, "PATTERN_PAIRS", 0)  # too many patterns: hot values after all
    assert rows_of(subsumption.remove_subsumed(df, method="pivot")) == want


def test_streamed_merges_and_late_rows(spark, tmp_path):
    schema = "at string, k int, a string, b int, c int"
    parts = [
        [("2024-01-01 00:01:00", 1, "a", 1, N), ("2024-01-01 00:02:00", 1, "a", N, 2), ("2024-01-01 00:02:00", 2, "a", N, 2)],
        [("2024-01-03 00:00:00", 3, "z", 1, 1)],
        [("2024-01-04 00:00:00", 3, "z", 1, 1)],  # the watermark takes a batch to hold back rows
        [("2024-01-01 00:03:00", 1, "late", 7, N), ("2024-01-05 00:00:00", 3, "z", 1, 1)],
        [("2024-01-07 00:00:00", 3, "z", 1, 1)],
    ]
    frames = [spark.createDataFrame(p, schema).withColumn("ts", F.to_timestamp("at")).drop("at") for p in parts]
    for frame in frames:
        frame.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    late = windows.LateRows()
    spark.streams.addListener(late)
    try:
        stream = spark.readStream.schema(frames[0].schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
        out = windows.windowed_complementation(stream, "ts", ["k"], ["a", "b", "c"], "1 hour")
        q = out.writeStream.format("memory").queryName("merged").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
        q.awaitTermination()
        until = time.time() + 20
        while not late.dropped.get("merged") and time.time() < until:
            time.sleep(0.2)
    finally:
        spark.streams.removeListener(late)
    assert rows_of(spark.table("merged").where("k < 3").select("k", "a", "b", "c")) == [(1, "a", 1, 2), (2, "a", N, 2)]
    assert late.dropped["merged"] == 1
    batch = windows.windowed_complementation(frames[0], "ts", ["k"], ["a", "b", "c"], "1 hour").select("k", "a", "b", "c")
    assert rows_of(batch) == [(1, "a", 1, 2), (2, "a", N, 2)]
