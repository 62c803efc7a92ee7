"""Planner, costs, rewrite rules, SQL surface, streams and physical plans."""

import pytest
from pyspark.sql import functions as F

from nullfuse.functions import sqlapi
from nullfuse.operators.relation import prepared
from nullfuse.operators.subsumption import remove_subsumed
from nullfuse.plans import algebra, costs, planner
from nullfuse.plans import predicates as P
from nullfuse.streaming import windows

N = None


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture(scope="module")
def r(spark):
    rows = [(i, i % 3, N if i % 4 else i % 5, N if i % 2 else "x") for i in range(60)] + [(i, N, N, N) for i in range(0, 60, 7)]
    return spark.createDataFrame(rows, "k int, a int, b int, c string")


def test_planner(spark, r):
    cols = ["k", "a", "b", "c"]
    assert planner.choose_method(prepared(r, cols, [], None, True), cols).partition_by == ["k"]
    key = r.where("a is not null")
    assert planner.choose_method(prepared(key, cols, [], None, True), cols).method == "key"
    rest = ["a", "b", "c"]
    many = spark.range(5000).select((F.col("id") % 3).alias("a"), F.when(F.col("id") % 2 == 0, F.col("id") % 7).alias("b"), F.when(F.col("id") % 5 == 0, F.lit("x")).alias("c"))
    assert planner.choose_method(prepared(many, rest, [], None, True), rest).method in ("partition", "null_pattern")
    assert planner.choose_method(prepared(r.limit(0), cols, [], None, True), cols).method == "key"
    found = costs.profile(r, cols)
    assert (found["k"].n, found["k"].n_distinct, found["k"].n_null, found["a"].n_null) == (69, 60, 0, 9)
    assert planner.choose_partition_column(found) == "k"
    assert planner.greedy_columns(found, 1) == ["k"]


def test_cost_of_one_column_by_hand(spark):
    df = spark.createDataFrame([(1, "p"), (1, "q"), (2, "r"), (N, "s"), (N, "t"), (N, "u")], "a int, b string")
    row = costs.partition_cost(df, ["a", "b"], ["a"]).first()
    assert tuple(row) == (6, 2, 9, 17)
    assert costs.comparisons(df, ["a", "b"]) == 30


def test_keyed_plans_have_no_nested_loop(r):
    for options in ({"method": "null_pattern"}, {"method": "partition", "partition_by": ["k"]}):
        text = plan_of(remove_subsumed(r, **options))
        assert "CartesianProduct" not in text
        assert "LeftAnti" in text
        if options["method"] == "null_pattern":
            assert "BroadcastNestedLoopJoin" not in text


def test_monotone_predicates():
    c = P.Compare("x", "=", 1)
    assert P.is_monotone(c) and P.is_monotone(P.Not(c)) and P.is_monotone(P.HasValue("x"))
    assert P.is_monotone(P.All((c, P.Like("y", "a%")))) and P.is_monotone(P.AnyOf((P.OneOf("x", (1, 2)), P.Between("y", 1, 2))))
    assert not P.is_monotone(P.IsMissing("x")) and not P.is_monotone(P.Not(P.HasValue("x")))
    assert not P.is_monotone(P.Sql("coalesce(x, 0) = 0", ("x",)))
    assert P.is_monotone(P.Sql("coalesce(x, 0) = 0", ("x",)), never_null=["x"])


def test_rules_fire_only_under_their_guards(spark, r):
    rel = algebra.Relation.of(r, not_null=("k",))
    assert rel.beta().where(P.Compare("a", "=", 1)).optimized().log == ["04"]
    assert rel.beta().where(P.IsMissing("a")).optimized().log == []
    assert "07" in rel.beta().group([], m=("max", "a")).optimized().log
    assert rel.beta().group([], s=("sum", "a")).optimized().log == []
    assert "09" in rel.beta().group(["k"], m=("max", "a")).optimized().log
    assert rel.beta().group(["a"], m=("max", "b")).optimized().log == []
    assert "10" in rel.group(["k"], s=("sum", "a")).beta().optimized().log
    assert rel.group(["a"], s=("sum", "b")).beta().optimized().log == []
    assert rel.beta().beta().optimized().log == ["11"]
    left, right = (algebra.Relation.of(r, not_null=("k",), domains={"k": x}) for x in "pq")
    assert "01" in left.minimum_union(right).optimized().log
    assert "02" in rel.minimum_union(rel).optimized().log
    pushed = rel.beta().where(P.Compare("a", "=", 1))
    assert sorted(pushed.to_df().collect()) == sorted(pushed.to_df(optimized=False).collect())


def test_filter_reaches_both_sides(spark, r, tmp_path):
    r.write.parquet(f"{tmp_path}/r")
    rel = algebra.Relation.of(spark.read.parquet(f"{tmp_path}/r"), not_null=("k",)).beta().where(P.Compare("a", "=", 1))
    text = plan_of(rel.to_df(method="null_pattern"))
    assert text.count("PushedFilters: [IsNotNull(a), EqualTo(a,1)]") >= 2


def test_sql_surface(spark):
    sqlapi.register(spark)
    spark.createDataFrame([(1, "a", N), (1, "a", "b"), (1, "a", "b"), (2, "a", N)], "k int, x string, y string").createOrReplaceTempView("t")
    got = spark.sql("SELECT * FROM remove_subsumed(1, TABLE(t) PARTITION BY k)").collect()
    assert sorted(tuple(x) for x in got) == [(1, "a", "b"), (2, "a", N)]
    row = spark.sql("SELECT null_pattern(array(x, y)) AS p, null_mask(array(x, y)) AS m, subsumes(array('a', 'b'), array(x, y)) AS s FROM t WHERE k = 2").first()
    assert tuple(row) == ("10", 1, True)


def test_stream_equals_batch(spark, tmp_path):
    rows = [(f"2024-01-01 00:{i % 50:02d}:00", i % 3, "x" if i % 2 else N, N if i % 5 else i % 4) for i in range(90)]
    df = spark.createDataFrame(rows, "at string, k int, a string, b int").select(F.to_timestamp("at").alias("ts"), "k", "a", "b")
    df = df.unionByName(spark.createDataFrame([("2024-01-05 00:00:00", 9, "z", 1)], "at string, k int, a string, b int").select(F.to_timestamp("at").alias("ts"), "k", "a", "b"))
    df.repartition(3).write.parquet(f"{tmp_path}/in")
    want = {tuple(x) for x in windows.windowed_subsumption(df, "ts", ["k"], ["a", "b"], "20 minutes").where("k < 9").collect()}
    stream = spark.readStream.schema(df.schema).parquet(f"{tmp_path}/in")
    out = windows.windowed_subsumption(stream, "ts", ["k"], ["a", "b"], "20 minutes")
    q = out.writeStream.format("memory").queryName("win").option("checkpointLocation", f"{tmp_path}/c1").trigger(availableNow=True).start()
    q.awaitTermination()
    assert {tuple(x) for x in spark.table("win").where("k < 9").collect()} == want
    sink = windows.IncrementalUnion(f"{tmp_path}/table", ["k", "a", "b"])
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    q = stream.writeStream.foreachBatch(sink).option("checkpointLocation", f"{tmp_path}/c2").trigger(availableNow=True).start()
    q.awaitTermination()
    version = max(p["batchId"] for p in q.recentProgress if p["numInputRows"])
    whole = {tuple(x) for x in remove_subsumed(df.select("k", "a", "b"), method="pivot").collect()}
    assert {tuple(x) for x in sink.read(spark, version).collect()} == whole


def test_keyed_state(spark, tmp_path):
    rows = [("2024-01-01 00:00:00", 1, "a", N), ("2024-01-01 00:01:00", 1, "a", 2), ("2024-01-01 00:02:00", 1, "b", N), ("2024-01-01 00:02:00", 2, N, 3)]
    schema = "at string, k int, a string, b int"
    first = spark.createDataFrame(rows, schema).withColumn("ts", F.to_timestamp("at")).drop("at")
    later = spark.createDataFrame([("2024-01-02 00:00:00", 3, "z", 1)], schema).withColumn("ts", F.to_timestamp("at")).drop("at")
    last = spark.createDataFrame([("2024-01-03 00:00:00", 3, "z", 1)], schema).withColumn("ts", F.to_timestamp("at")).drop("at")
    for part in (first, later, last):
        part.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(first.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    q = windows.keyed_maximal_set(stream, "ts", "k", ["a", "b"]).writeStream.format("memory").queryName("state").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    assert {tuple(x) for x in spark.table("state").where("k <> '3'").collect()} == {("1", "a", "2"), ("1", "b", N), ("2", N, "3")}
