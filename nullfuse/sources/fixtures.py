"""Relations with NULLs derived from the given tables, as SQL that Spark and DuckDB read alike.

The tables hold no NULL and carry surrogate keys, so every relation here drops or
demotes the key and gets NULLs from a union, an outer join, a cube, an extraction
or injection by integer arithmetic. Names in braces are tables.
"""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nullfuse.sources.tables import TABLES, table


@dataclass(frozen=True)
class Fixture:
    """``key`` is a compared column without NULL, where there is one. ``lines``: the SQL asks no
    further lines of a text than so many, the others need not travel through its joins."""

    sql: str
    cols: tuple[str, ...]
    key: str | None = None
    lines: int | None = None


def _primes(below: int, n: int) -> list[int]:
    found: list[int] = []
    while len(found) < n:
        below -= 1
        if all(below % d for d in range(2, int(below**0.5) + 1)):
            found.append(below)
    return found


def _holed(expr: str, i: int, rate: float, key: str = "k") -> str:
    """expr, NULL for a share of keys that depends on the column."""
    prime = _primes(998, i)[-1]
    return f"CASE WHEN ({key} * {7919 + 2 * i * i + i} + {i * 104729}) % {prime} < {int(prime * rate)} THEN NULL ELSE {expr} END AS c{i}"


def _with_copies(base: str, cols: Sequence[str], share: int, fixed: int = 1) -> str:
    """base and, for share of 10000 keys, copies with the last filled column blanked; the
    first ``fixed`` columns are never blanked. ``base`` has a column k."""
    free = cols[fixed:]
    blanked = []
    for i, c in enumerate(cols):
        later = " AND ".join(f"{x} IS NULL" for x in cols[i + 1 :])
        blanked.append(c if i < fixed else f"CASE WHEN {later or 'TRUE'} THEN NULL ELSE {c} END AS {c}")
    some = " OR ".join(f"{c} IS NOT NULL" for c in free)
    return f"SELECT {', '.join(cols)} FROM ({base}) b UNION SELECT {', '.join(blanked)} FROM ({base}) b WHERE (k * 613 + 5) % 10000 < {share} AND ({some})"


def generated(rate: float, share: int, columns: int = 6, replicas: int = 1, key: bool = True) -> Fixture:
    """Synthetic relation over orders: a key, columns with NULLs at ``rate``, and subsumed
    copies of ``share`` in 10000 tuples; without them it is its own result. ``replicas``
    repeats it with keys moved on."""
    exprs = ["o_custkey", "CAST(floor(o_totalprice) AS BIGINT) % 1000", "CAST(year(o_orderdate) AS BIGINT)", "CAST(month(o_orderdate) AS BIGINT)", "CAST(day(o_orderdate) AS BIGINT)"]
    exprs += [f"(k * {31 + 2 * i} + o_custkey * {7 + i}) % {10 + 13 * i}" for i in range(6, columns)]
    cols = ["k", *(f"c{i}" for i in range(1, columns))]
    held = ", ".join(_holed(e, i, rate) for i, e in enumerate(exprs[: columns - 1], 1))
    moved = "o_orderkey" if replicas == 1 else "o_orderkey + r * (SELECT max(o_orderkey) + 1 FROM {orders})"
    source = "{orders}" if replicas == 1 else f"{{orders}} CROSS JOIN (VALUES {', '.join(f'(CAST({i} AS BIGINT))' for i in range(replicas))}) AS reps(r)"
    base = f"SELECT k, {held} FROM (SELECT CAST({moved} AS BIGINT) AS k, * FROM {source}) o"
    if key:
        return Fixture(_with_copies(base, cols, share), tuple(cols), "k")
    return Fixture(f"SELECT DISTINCT {', '.join(cols[1:])} FROM ({_with_copies(base, cols, share)}) g", tuple(cols[1:]))


def _columns_of_all_kinds() -> Fixture:
    rates, sizes = (0, 0.1, 0.3, 0.5, 0.7, 0.9), (20000, 2000, 200, 50, 20, 5)
    held = ", ".join(_holed(f"(k * {31 + 2 * i} + {i}) % {d}", i, r) for i, (r, d) in enumerate(zip(rates, sizes, strict=True), 1))
    base = f"SELECT k, {held} FROM (SELECT CAST(o_orderkey AS BIGINT) AS k FROM {{orders}}) o"
    cols = tuple(f"c{i}" for i in range(1, 7))
    return Fixture(_with_copies(base, cols, 526), cols, "c1")


def _when(cond: str, expr: str, name: str) -> str:
    return f"CASE WHEN {cond} THEN NULL ELSE {expr} END AS {name}"


def _floor(x: str) -> str:
    return f"CAST(floor({x}) AS BIGINT)"


def _padded(parts: Sequence[tuple[dict[str, str], str]], cols: dict[str, str]) -> str:
    """Outer union: each part gives some of the typed columns from a source."""
    return " UNION ".join(f"SELECT {', '.join(f'CAST({own.get(c, 'NULL')} AS {kind}) AS {c}' for c, kind in cols.items())} FROM {source}" for own, source in parts)


_WIDE = {"ck": "BIGINT", "nk": "BIGINT", "seg": "VARCHAR(32)", "ok": "BIGINT", "st": "VARCHAR(8)", "pr": "VARCHAR(32)", "pk": "BIGINT", "ln": "BIGINT", "rf": "VARCHAR(8)"}
_STAR_C = {"c_custkey": "BIGINT", "c_name": "VARCHAR(64)", "c_nationkey": "BIGINT", "c_mktsegment": "VARCHAR(32)"}
_STAR_S = {"s_suppkey": "BIGINT", "s_name": "VARCHAR(64)", "s_nationkey": "BIGINT"}
_STAR_P = {"p_partkey": "BIGINT", "p_name": "VARCHAR(128)", "p_brand": "VARCHAR(32)", "p_type": "VARCHAR(64)", "p_size": "BIGINT", "p_retailprice": "DOUBLE"}
_STAR_O = {"o_orderkey": "BIGINT", "o_custkey": "BIGINT", "o_orderstatus": "VARCHAR(8)", "o_totalprice": "DOUBLE", "o_orderpriority": "VARCHAR(32)"}
_STAR_L = {"l_orderkey": "BIGINT", "l_partkey": "BIGINT", "l_suppkey": "BIGINT", "l_linenumber": "BIGINT", "l_quantity": "DOUBLE", "l_discount": "DOUBLE", "l_tax": "DOUBLE", "l_returnflag": "VARCHAR(8)", "l_linestatus": "VARCHAR(8)"}
_STAR = {**_STAR_C, **_STAR_S, **_STAR_P, **_STAR_O, **_STAR_L}


def _own(cols: dict[str, str], only: Sequence[str] = ()) -> dict[str, str]:
    return {c: c for c in (only or cols)}


PEOPLE_A = f"SELECT DISTINCT CAST(c_nationkey AS BIGINT) AS nk, {_when('c_acctbal < 0', 'c_mktsegment', 'seg')}, {_when('c_custkey % 3 = 0', _floor('c_acctbal / 500'), 'bal')} FROM {{customer}}"
PEOPLE_B = f"SELECT DISTINCT CAST(s_nationkey AS BIGINT) AS nk, {_when('s_suppkey % 4 = 0', _floor('s_acctbal / 500'), 'bal')}, n_name AS nm FROM {{supplier}} JOIN {{nation}} ON s_nationkey = n_nationkey"

FIXTURES: dict[str, Fixture] = {
    "gen1_1": generated(0.054, 101), "gen1_5": generated(0.054, 526), "gen1_10": generated(0.054, 1111),
    "gen2_1": generated(0.462, 101), "gen2_5": generated(0.462, 526), "gen2_10": generated(0.462, 1111),
    "gen2_5_nokey": generated(0.462, 526, key=False),
    "gen2_wide20": generated(0.42, 526, 20), "gen2_wide40": generated(0.411, 526, 40),
    "gen2_cols": _columns_of_all_kinds(),
    "docs_meta": Fixture(
        "SELECT DISTINCT lang, source, nullif(split_part(text, chr(10), 2), '') AS line2, nullif(" + _floor("n_chars / 500.0") + ", 0) AS sz, CAST(quality AS BIGINT) AS quality, CAST(toxic AS BIGINT) AS toxic "
        "FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id",
        ("lang", "source", "line2", "sz", "quality", "toxic"), "source", lines=2,
    ),
    "crm1": Fixture(
        f"SELECT DISTINCT c_mktsegment AS seg, n_name AS nation, {_when('c_custkey % 3 = 0', 'r_name', 'region')}, {_when('c_custkey % 4 = 0', _floor('c_acctbal / 1000'), 'bal')}, "
        f"{_when('o_orderkey % 5 < 2', 'o_orderpriority', 'prio')}, {_when('o_orderkey % 7 < 3', 'o_orderstatus', 'stat')} "
        "FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey LEFT JOIN (SELECT * FROM {orders} WHERE o_custkey % 2 = 0) o ON c_custkey = o_custkey",
        ("seg", "nation", "region", "bal", "prio", "stat"), "nation",
    ),
    "crm2": Fixture(
        f"SELECT DISTINCT o_orderpriority AS prio, o_orderstatus AS st, {_when('o_orderkey % 3 = 0', 'CAST(year(o_orderdate) AS BIGINT)', 'yr')}, {_when('o_orderkey % 5 < 2', 'CAST(month(o_orderdate) AS BIGINT)', 'mo')}, "
        f"{_when('o_orderkey % 7 < 2', _floor('o_totalprice / 10000'), 'amt')} FROM {{orders}}",
        ("prio", "st", "yr", "mo", "amt"), "prio",
    ),
    "crm3": Fixture(
        f"SELECT DISTINCT CAST(s_nationkey AS BIGINT) AS nk, r_name AS rg, {_when('s_suppkey % 3 = 0', _floor('s_acctbal / 1000'), 'bal')}, p_brand AS br, {_when('l_linenumber % 4 = 0', 'p_type', 'ty')}, "
        f"{_when('l_orderkey % 3 = 0', 'l_returnflag', 'rf')}, {_when('l_orderkey % 5 < 2', _floor('p_size / 10.0'), 'sz')}, CAST(NULL AS BIGINT) AS gap "
        "FROM {lineitem} JOIN {supplier} ON l_suppkey = s_suppkey JOIN {part} ON l_partkey = p_partkey JOIN {nation} ON s_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey",
        ("nk", "rg", "bal", "br", "ty", "rf", "sz", "gap"), "br",
    ),
    "wide_union": Fixture(
        _padded(
            [
                ({"ck": "c_custkey", "nk": "c_nationkey", "seg": "c_mktsegment"}, "{customer}"),
                ({"ck": "o_custkey", "ok": "o_orderkey", "st": "o_orderstatus", "pr": "o_orderpriority"}, "{orders}"),
                ({"ck": "c_custkey", "nk": "c_nationkey", "seg": "c_mktsegment", "ok": "o_orderkey", "st": "o_orderstatus", "pr": "o_orderpriority", "pk": "l_partkey", "ln": "l_linenumber", "rf": "l_returnflag"}, "{lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey"),
            ],
            _WIDE,
        ),
        tuple(_WIDE), "ck",
    ),
    "star_27": Fixture(
        _padded(
            [
                (_own(_STAR_C), "{customer}"), (_own(_STAR_S), "{supplier}"), (_own(_STAR_P), "{part}"), (_own(_STAR_O), "{orders}"),
                (_own(_STAR_L), "{lineitem}"), (_own({}, ("p_partkey", "p_brand")), "{part} WHERE p_partkey % 100 = 0"), (_own({}, ("o_orderkey", "o_custkey")), "{orders} WHERE o_orderkey % 500 = 0"),
            ],
            _STAR,
        ),
        tuple(_STAR),
    ),
    "pages_meta": Fixture(
        "SELECT DISTINCT " + ", ".join(
            f"nullif(trim(regexp_extract({source}, '{pattern}', 1)), '') AS {name}"
            for name, source, pattern in (
                ("host", "url", "^https?://(?:www[.]|m[.])?([^/?#]+)"), ("lang", "url", "/(en|fr|de|es|it|zh|ja)/"), ("page", "url", "page=([0-9]+)"),
                ("ref", "url", "ref=([a-z]+)"), ("frag", "url", "#([a-z]+)"), ("title", "html", "<title>([^<]*)</title>"),
            )
        ) + " FROM {pages}",
        ("host", "lang", "page", "ref", "frag", "title"), "host",
    ),
    "events_extract": Fixture(
        f"SELECT DISTINCT CAST(user_id AS BIGINT) AS user_id, event_type, nullif(regexp_extract(props, '\"k\": *([0-9]+)', 1), '') AS k, nullif(regexp_extract(props, '\"z\": *([0-9]+)', 1), '') AS z, {_when('value < 10', _floor('value'), 'v')} FROM {{events}}",
        ("user_id", "event_type", "k", "z", "v"), "user_id",
    ),
    "cube4": Fixture(
        "SELECT l_returnflag, l_linestatus, CAST(l_linenumber AS BIGINT) AS l_linenumber, CAST(y AS BIGINT) AS y FROM (SELECT l_returnflag, l_linestatus, l_linenumber, year(l_shipdate) AS y FROM {lineitem}) l GROUP BY CUBE (l_returnflag, l_linestatus, l_linenumber, y)",
        ("l_returnflag", "l_linestatus", "l_linenumber", "y"),
    ),
    "people": Fixture(f"SELECT nk, seg, bal, CAST(NULL AS VARCHAR(32)) AS nm FROM ({PEOPLE_A}) a UNION SELECT nk, CAST(NULL AS VARCHAR(32)) AS seg, bal, nm FROM ({PEOPLE_B}) b", ("nk", "seg", "bal", "nm"), "nk"),
    "entities": Fixture(
        f"SELECT CAST(o_orderkey AS BIGINT) AS tid, CAST(o_custkey AS BIGINT) AS oid, {_when('o_orderkey % 3 = 0', 'c_mktsegment', 'seg')}, {_when('o_orderkey % 4 = 1', 'CAST(c_nationkey AS BIGINT)', 'nk')}, "
        f"{_when('o_orderkey % 5 < 3', 'o_orderstatus', 'st')}, {_when('o_orderkey % 7 < 4', 'o_orderpriority', 'prio')}, {_when('o_orderkey % 2 = 0', _floor('c_acctbal / 1000'), 'bal')} "
        "FROM {orders} JOIN {customer} ON o_custkey = c_custkey",
        ("seg", "nk", "st", "prio", "bal"), "oid",
    ),
}


def select(spark: SparkSession, sf_dir: str, sql: str, lines: int | None = None) -> DataFrame:
    """The rows of a fixture's SQL over the tables in sf_dir; with ``lines`` texts go into it up to that line."""
    used = {name: table(spark, sf_dir, name) for name in TABLES if "{" + name + "}" in sql}
    if lines:
        used["documents"] = used["documents"].withColumn("text", F.substring_index("text", "\n", lines))
    return spark.sql(re.sub(r"VARCHAR\(\d+\)", "STRING", sql), **used)


def duck(sql: str) -> str:
    """The same SQL for DuckDB, where the tables are views."""
    return sql.format(**{name: name for name in TABLES})


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return select(spark, sf_dir, FIXTURES[name].sql, FIXTURES[name].lines)
