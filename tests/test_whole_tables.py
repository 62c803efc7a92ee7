"""Queries on the given tables read whole tables, and agree with brute force."""

from collections import defaultdict

import pytest
from test_fusion import beta, complements

from nullfuse import catalogue
from nullfuse.operators import subsumption
from nullfuse.sources.fixtures import FIXTURES, load, select

SMALL = "/root/testdata/sf0.001"


def test_star_reads_whole_tables(spark):
    star, cols = load(spark, SMALL, "star_27"), list(FIXTURES["star_27"].cols)
    orders, lines = (select(spark, SMALL, f"SELECT * FROM {{{t}}}") for t in ("orders", "lineitem"))
    assert star.where("l_orderkey is not null").count() == lines.select([c for c in cols if c.startswith("l_")]).distinct().count()
    assert star.where("o_totalprice is not null").count() == orders.count()
    some = star.where("coalesce(o_orderkey, l_orderkey, p_partkey, c_custkey, s_suppkey) in (1, 2, 3, 100, 500, 1000, 1500)")
    rows = [tuple(r) for r in some.collect()]
    want = beta(rows)
    assert 0 < len(want) < len(rows)
    assert {tuple(r) for r in subsumption.remove_subsumed(some, cols).collect()} == want


def test_complement_union_takes_all_nations(spark):
    a, b = catalogue.people(spark, SMALL)
    groups = defaultdict(set)
    for r in a.collect():
        groups[r["nk"]].add((r["nk"], r["seg"], r["bal"], None))
    for r in b.collect():
        groups[r["nk"]].add((r["nk"], None, r["bal"], r["nm"]))
    want = set()
    for rows in groups.values():
        rows = sorted(rows, key=repr)
        near = {x: {y for y in rows if complements(x[1:], y[1:])} for x in rows}

        def grow(held, free, out, near=near):
            """Maximal sets by Bron and Kerbosch."""
            if not free and not out:
                want.add(tuple(next((x[c] for x in held if x[c] is not None), None) for c in range(4)))
            for x in sorted(free, key=repr):
                grow([*held, x], free & near[x], out & near[x])
                free, out = free - {x}, out | {x}

        grow([], set(rows), set())
    got = [tuple(r) for r in catalogue.QUERIES["complement_union_people"](spark, SMALL).collect()]
    assert set(got) == want
    assert {r[0] for r in got} == set(groups)


def test_fixtures_read_whole_tables(spark):
    joined = "FROM {orders} JOIN {customer} ON o_custkey = c_custkey"
    assert load(spark, SMALL, "entities").count() == select(spark, SMALL, f"SELECT o_orderkey {joined}").count()
    lines = select(spark, SMALL, "SELECT DISTINCT l_orderkey, l_partkey, l_linenumber, l_returnflag FROM {lineitem}")
    assert load(spark, SMALL, "wide_union").where("ln is not null").count() == lines.count()
    assert load(spark, SMALL, "crm2").select("prio", "st").distinct().count() == select(spark, SMALL, "SELECT DISTINCT o_orderpriority, o_orderstatus FROM {orders}").count()
    brands = select(spark, SMALL, "SELECT DISTINCT s_nationkey, p_brand FROM {lineitem} JOIN {supplier} ON l_suppkey = s_suppkey JOIN {part} ON l_partkey = p_partkey")
    assert load(spark, SMALL, "crm3").select("nk", "br").distinct().count() == brands.count()


def test_documents_go_into_joins_by_their_first_lines(spark):
    """Of docs_meta: the join with labels moves two lines of a text, and the rows stay the same."""
    got = load(spark, SMALL, "docs_meta")
    assert "substring_index" in got._jdf.queryExecution().optimizedPlan().toString()
    want = select(spark, SMALL, FIXTURES["docs_meta"].sql)
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


@pytest.mark.parametrize("name", ["fig_outer_union", "fig_null_patterns", "fig_subsumption", "fig_complementation"])
def test_figures_read_given_tables(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in ("orders", "customer"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    got = catalogue.QUERIES[name](spark, SMALL)
    assert {f.rsplit("/", 1)[-1] for f in got.inputFiles()} >= {"orders.parquet", "customer.parquet"} or name == "fig_complementation"
    rows = [tuple(r) for r in got.collect()]
    want = con.execute(catalogue.SQL[name]).fetchall()
    assert sorted(rows, key=repr) == sorted(want, key=repr)
    assert len(rows) > 7
