"""Worked example, definitions on random relations, and invariants."""

import itertools
import random
import re

import pytest

from nullfuse.operators import complement, subsumption, union

N = None
EXAMPLE = [
    (1, 1, "A", "d1", "m", "s12", N), (2, 1, "A", N, N, "s12", N), (3, 2, "B", "d2", "m", "s34", N), (4, 2, "B", "d2", N, N, "AB"),
    (5, 2, "B", "d2", "m", N, N), (6, 1, "A", N, "f", N, "B"), (7, 1, "A", "d1", "m", N, "O"),
]
COLS = ["a", "b", "c", "d", "e"]
SCHEMA = "tid long, oid long, a string, b string, c string, d string, e string"
METHODS = [
    {"method": "naive"}, {"method": "simple"}, {"method": "simple_grouped"}, {"method": "sql_not_exists"}, {"method": "null_pattern"},
    {"method": "null_pattern_levels"}, {"method": "null_pattern_merge"}, {"method": "pivot"}, {"method": "auto"},
    {"method": "partition", "partition_by": ["a"]}, {"method": "partition", "partition_by": ["b"], "inner": "null_pattern"},
    {"method": "partition", "partition_by": ["a", "b"]}, {"method": "partition", "partition_by": ["b", "c"], "inner": "array"},
    {"method": "partition", "partition_by": ["a", "c"], "inner": "null_pattern"}, {"method": "partition"},
]


def subsumes(u, t):
    return all(x is None or x == y for x, y in zip(t, u)) and sum(x is None for x in u) < sum(x is None for x in t)


def beta(rows):
    rows = set(rows)
    return {t for t in rows if not any(subsumes(u, t) for u in rows)}


def complements(x, y):
    ok = all(a is None or b is None or a == b for a, b in zip(x, y))
    both = any(a is not None and b is not None for a, b in zip(x, y))
    return ok and both and any(a is not None and b is None for a, b in zip(x, y)) and any(a is None and b is not None for a, b in zip(x, y))


def kappa(rows):
    rows, out = sorted(set(rows), key=repr), set()
    n = len(rows)
    edge = [[complements(rows[i], rows[j]) for j in range(n)] for i in range(n)]
    for size in range(n, 0, -1):
        for s in itertools.combinations(range(n), size):
            if all(edge[i][j] for i, j in itertools.combinations(s, 2)) and not any(all(edge[k][i] for i in s) for k in range(n) if k not in s):
                out.add(tuple(next((rows[i][c] for i in s if rows[i][c] is not None), None) for c in range(len(rows[0]))))
    return out


def relations(count, seed, width=5, values=(0, 1), share=0.4, most=8):
    rng = random.Random(seed)
    for _ in range(count):
        yield [tuple(None if rng.random() < share else rng.choice(values) for _ in range(width)) for _ in range(rng.randint(1, most))]


@pytest.fixture(scope="module")
def example(spark):
    return spark.createDataFrame(EXAMPLE, SCHEMA)


@pytest.mark.parametrize("options", METHODS, ids=str)
def test_worked_example(example, options):
    got = subsumption.remove_subsumed(example, COLS, **options)
    assert sorted(r["tid"] for r in got.collect()) == [1, 3, 4, 6, 7]


def stacked(spark, many, width=5):
    """Relations as one, told apart by a column to compare within."""
    rows = [(g, *t) for g, r in enumerate(many) for t in r]
    return spark.createDataFrame(rows, "g int, " + ", ".join(f"{c} int" for c in "abcdefgh"[:width]))


@pytest.mark.parametrize("options", METHODS, ids=str)
def test_definition_on_random_relations(spark, options):
    many = list(relations(150, 1))
    df = stacked(spark, many)
    got = {tuple(r) for r in subsumption.remove_subsumed(df, COLS, within=["g"], **options).collect()}
    assert got == {(g, *t) for g, r in enumerate(many) for t in beta(r)}


def test_without_object_ids(spark):
    rows = next(relations(1, 5, values=tuple(range(4)), most=60, share=0.5)) * 2 + [(N,) * 5]
    df = spark.createDataFrame(rows, ", ".join(f"{c} int" for c in COLS))
    for options in METHODS:
        got = [tuple(r) for r in subsumption.remove_subsumed(df, **options).collect()]
        assert len(got) == len(set(got)) and set(got) == beta(rows), options


def test_ordered_needs_a_chain(spark):
    chain = spark.createDataFrame([(1, 1, 1), (1, 1, N), (1, N, N), (2, 1, N), (2, N, N), (3, N, N)], "a int, b int, c int")
    assert {tuple(r) for r in subsumption.remove_subsumed(chain, method="ordered").collect()} == {(1, 1, 1), (2, 1, N), (3, N, N)}
    free = spark.createDataFrame([(1, 1, 1), (1, 1, N), (N, N, N), (2, N, N)], "a int, b int, c int")
    assert {tuple(r) for r in subsumption.remove_subsumed(free, method="ordered").collect()} == {(1, 1, 1), (2, N, N)}
    with pytest.raises(subsumption.NoFavorableOrdering):
        subsumption.remove_subsumed(spark.createDataFrame([(1, N), (N, 1)], "a int, b int"), method="ordered")


def test_values_and_edges(spark):
    from nullfuse.operators.relation import NotComparable

    nan = float("nan")
    df = spark.createDataFrame([(nan, "x"), (nan, None), (-0.0, None), (0.0, "y"), (None, "")], "a double, b string")
    for method in ("null_pattern", "pivot", "simple"):
        assert subsumption.remove_subsumed(df, method=method).count() == 3, method
    empty = df.limit(0)
    alone = spark.createDataFrame([(None, None)], "a int, b int")
    for method in ("naive", "simple", "null_pattern", "pivot", "auto"):
        assert subsumption.remove_subsumed(empty, method=method).count() == 0
        assert subsumption.remove_subsumed(alone, method=method).count() == 1
    wide = spark.createDataFrame([tuple(range(70)), (*range(69), None), (None,) * 70], ", ".join(f"c{i} int" for i in range(70)))
    for method in ("simple", "pivot", "auto"):
        assert subsumption.remove_subsumed(wide, method=method).count() == 1
    with pytest.raises(subsumption.TooLarge):
        subsumption.remove_subsumed(wide, method="null_pattern").count()
    with pytest.raises(NotComparable):
        subsumption.remove_subsumed(spark.createDataFrame([({"a": 1},)], "m map<string,int>"))
    with pytest.raises(subsumption.TooLarge):
        subsumption.remove_subsumed(df, method="simple", cap=2)


def test_duplicates_and_lineage(spark):
    df = spark.createDataFrame([(1, 1, 1), (2, 1, 1), (3, 1, N)], "id int, a int, b int")
    assert subsumption.remove_subsumed(df, ["a", "b"], lineage="id").select("id").first()[0] == [1, 2]
    assert sorted(r[0] for r in subsumption.remove_subsumed(df, ["a", "b"], dedupe=False, method="pivot").collect()) == [1, 2]
    pairs = {tuple(r) for r in subsumption.explain_subsumed(df, ["a", "b"], "id").collect()}
    assert pairs == {(3, 1), (3, 2)}


def test_cross_source_rule(spark):
    rng = random.Random(3)
    for _ in range(6):
        a = [(rng.choice((0, 1, N)), rng.choice((0, 1, N)), rng.choice((0, N))) for _ in range(5)]
        b = [(rng.choice((0, 1, N)), rng.choice((0, 1, N)), rng.choice((0, N))) for _ in range(5)]
        left, right = spark.createDataFrame(list(beta(a)), "x int, y int, p int"), spark.createDataFrame(list(beta(b)), "x int, y int, q int")
        padded = [(x, y, p, N) for x, y, p in a] + [(x, y, N, q) for x, y, q in b]
        got = [tuple(r) for r in union.remove_subsumed_across(left, right).select("x", "y", "p", "q").collect()]
        assert len(got) == len(set(got)) and set(got) == beta(padded)


def test_complement_example(example):
    merged = complement.merge_complements(example, COLS, within=["oid"], lineage="tid")
    rows = {tuple(r[c] for c in COLS): r["tid"] for r in merged.collect()}
    assert rows == {
        ("A", "d1", "m", "s12", "O"): [[1, 7], [2, 7]], ("A", N, "f", "s12", "B"): [[2, 6]],
        ("B", "d2", "m", "s34", "AB"): [[3, 4]], ("B", "d2", "m", N, "AB"): [[4, 5]],
    }
    assert complement.merge_complements(example, COLS, within=["oid"], drop_subsumed=True, carry=["tid"]).count() == 3


def test_complement_on_random_relations(spark):
    many = list(relations(80, 9))
    got = {tuple(r) for r in complement.merge_complements(stacked(spark, many), COLS, within=["g"]).collect()}
    assert got == {(g, *t) for g, r in enumerate(many) for t in kappa(r)}


def test_complement_union_is_not_associative(spark):
    def rel(*rows):
        return spark.createDataFrame(list(rows), "x int, y int, z int")

    a, b, c = rel((1, 1, N)), rel((N, 1, 1)), rel((1, N, 2))

    def rows(df):
        return {tuple(r) for r in df.collect()}

    join = complement.complement_union
    assert rows(join(join(a, b), c)) == {(1, 1, 1), (1, N, 2)}
    assert rows(join(a, join(b, c))) == {(1, 1, 1), (1, 1, 2)}
    assert rows(join(a, b)) == rows(join(b, a))


def test_limits_raise(spark):
    rows = [(1, i, N) if i % 2 else (1, N, i) for i in range(8)]
    with pytest.raises(Exception, match="hang together"):
        complement.merge_complements(spark.createDataFrame(rows, "a int, b int, c int"), max_component=3).count()


def test_outer_join_by_minimum_union(spark):
    a = spark.createDataFrame([(1, "x"), (2, "y"), (4, "w")], "k int, a string")
    b = spark.createDataFrame([(2, "u"), (2, "v"), (3, "z")], "k int, b string")
    want = {tuple(r) for r in a.join(b, "k", "full").select("k", "a", "b").collect()}
    assert {tuple(r) for r in union.full_outer_via_minunion(a, b, ["k"]).select("k", "a", "b").collect()} == want
    want = {tuple(r) for r in a.join(b, "k", "left").select("k", "a", "b").collect()}
    assert {tuple(r) for r in union.optional(a, b, ["k"]).select("k", "a", "b").collect()} == want


@pytest.mark.parametrize("inner", ["simple", "array", "null_pattern"])
@pytest.mark.parametrize("by", [["a"], ["a", "b"]])
def test_null_partition_by_its_survivors(spark, inner, by):

    rows = [r for r in itertools.product([None, 1, 2], [None, 1], [None, 5, 6]) if sum(x or 0 for x in r) % 4 != 3]
    df = spark.createDataFrame(rows + rows[:3], "a int, b int, c int")
    want = {r for r in rows if not any(r != u and all(x is None or x == y for x, y in zip(r, u, strict=True)) for u in rows)}
    for leg in ("survivors", "pivot"):
        got = subsumption.remove_subsumed(df, method="partition", partition_by=by, inner=inner, null_leg=leg)
        assert {tuple(r) for r in got.collect()} == want, leg
    with pytest.raises(ValueError, match="null_leg"):
        subsumption.remove_subsumed(df, method="partition", partition_by=by, null_leg="other")


def test_too_large_a_null_partition_is_refused(spark):
    df = spark.createDataFrame([(None, i) for i in range(20)] + [(1, 1)], "a int, b int")
    with pytest.raises(subsumption.TooLarge):
        subsumption.remove_subsumed(df, method="partition", partition_by=["a"], null_leg="survivors", cap=5)


def test_all_choices_cost_what_each_costs(spark):
    from itertools import combinations

    from nullfuse.plans import costs

    rows = [(i % 3 or None, i % 5 or None, None if i % 4 else i, i % 2) for i in range(60)]
    df = spark.createDataFrame(rows, "a int, b int, c int, d int")
    for k in (1, 2, 4):
        got = {r["columns"]: r["total"] for r in costs.enumerate_partitions(df, list("abcd"), k).collect()}
        assert got == {"+".join(by): costs.partition_cost(df, list("abcd"), by).first()["total"] for by in combinations("abcd", k)}


def test_crowded_groups_and_large_relations_are_compared_whole(spark, monkeypatch):
    rng = random.Random(6)
    rows = [(1, *(rng.choice((N, 1, 2)) for _ in range(3))) for _ in range(60)]
    loose = [(N, *r[1:]) if i % 3 else r for i, r in enumerate(rows)]
    monkeypatch.setattr(subsumption, "BLOCK_ROWS", 3)
    monkeypatch.setattr(subsumption, "PAIRWISE_ROWS", 10)  # these refused more rows before
    for some in (rows, loose):
        df = spark.createDataFrame(some, "a int, b int, c int, d int")
        for options in ({"method": "simple"}, {"method": "simple_grouped"}, {"method": "sql_not_exists"}, {"method": "partition", "partition_by": ["b"], "null_leg": "survivors"}):
            assert {tuple(r) for r in subsumption.remove_subsumed(df, **options).collect()} == beta(some), options


def test_few_victims_of_a_large_group_are_told_apart(spark):
    """3,000 victims among 6,000 tuples that agree on the only column without NULL: no task compares them all."""
    rows = [(1, i, i % 7) for i in range(3000)] + [(1, i, N) for i in range(2990, 5990)] + [(1, N, 3), (1, N, 9)]
    df = spark.createDataFrame(rows, "a int, b int, c int")
    got = subsumption.remove_subsumed(df, method="partition", partition_by=["a"])
    assert re.search(r"Join \[a#\w+, b#", got._jdf.queryExecution().executedPlan().toString())
    assert {tuple(r) for r in got.collect()} == {r for r in rows if r[1:] != (N, 3) and not (r[2] is N and r[1] < 3000)}
