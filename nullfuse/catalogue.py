"""The fusion queries by name, each with the SQL of its definition."""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nullfuse.functions.tuples import null_pattern
from nullfuse.operators import complement, joins, subsumption, union
from nullfuse.plans import algebra, costs, oracle, planner
from nullfuse.plans import predicates as P
from nullfuse.sources.fixtures import FIXTURES, PEOPLE_A, PEOPLE_B, duck, load, select

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def _add(name: str, query: Query, sql: str | None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


# ---- worked example: seven tuples, tid and oid are carried

EXAMPLE = """(VALUES (1, 1, 'A', 'd1', 'm', 's12', NULL), (2, 1, 'A', NULL, NULL, 's12', NULL), (3, 2, 'B', 'd2', 'm', 's34', NULL),
(4, 2, 'B', 'd2', NULL, NULL, 'AB'), (5, 2, 'B', 'd2', 'm', NULL, NULL), (6, 1, 'A', NULL, 'f', NULL, 'B'), (7, 1, 'A', 'd1', 'm', NULL, 'O')) AS x(tid, oid, a, b, c, d, e)"""
EXAMPLE_SQL = f"SELECT CAST(tid AS BIGINT) AS tid, CAST(oid AS BIGINT) AS oid, a, b, c, d, e FROM {EXAMPLE}"
EXAMPLE_COLS = ["a", "b", "c", "d", "e"]


def example(spark: SparkSession) -> DataFrame:
    return spark.sql(EXAMPLE_SQL)


# ---- the example's job on orders and customers: two sources with their own schemas, tid and oid are carried

SOURCE_A = f"SELECT tid, oid, seg, nk, st, prio FROM ({FIXTURES['entities'].sql}) e WHERE tid % 2 = 0"
SOURCE_B = f"SELECT tid, oid, seg, st, prio, bal FROM ({FIXTURES['entities'].sql}) e WHERE tid % 2 = 1"
_FC = list(FIXTURES["entities"].cols)
_FIG = f"SELECT tid, oid, seg, nk, st, prio, CAST(NULL AS BIGINT) AS bal FROM ({duck(SOURCE_A)}) a UNION SELECT tid, oid, seg, NULL, st, prio, bal FROM ({duck(SOURCE_B)}) b"


def sources_union(s: SparkSession, d: str) -> DataFrame:
    """The orders of even and of odd keys, each side without a column of the other, brought together."""
    return union.outer_union(select(s, d, SOURCE_A), select(s, d, SOURCE_B)).select("tid", "oid", *_FC)


_add("fig_outer_union", sources_union, f"SELECT tid, oid, {', '.join(_FC)} FROM ({_FIG}) x")
_add(
    "fig_null_patterns",
    lambda s, d: sources_union(s, d).select("tid", null_pattern(_FC).alias("pattern")),
    "SELECT tid, " + " || ".join(f"CASE WHEN {c} IS NULL THEN '0' ELSE '1' END" for c in _FC) + f" AS pattern FROM ({_FIG}) x",
)
_add(
    "fig_subsumption",
    lambda s, d: subsumption.remove_subsumed(sources_union(s, d), _FC, method="null_pattern"),
    f"WITH r AS (SELECT min(tid) AS tid, arg_min(oid, tid) AS oid, {', '.join(_FC)} FROM ({_FIG}) x GROUP BY {', '.join(_FC)}) SELECT * FROM r t WHERE NOT EXISTS (SELECT 1 FROM r u WHERE {oracle.below(_FC)})",
)
_add("fig_complementation", lambda s, d: complement.merge_complements(sources_union(s, d).drop("tid"), _FC, within=["oid"]), oracle.kappa(_FIG, _FC, ["oid"]))
# ---- the example itself, with its last result

_add(
    "fig_complement_then_subsume",
    lambda s, d: complement.merge_complements(example(s).drop("tid"), EXAMPLE_COLS, within=["oid"], drop_subsumed=True),
    oracle.beta(oracle.kappa(EXAMPLE_SQL, EXAMPLE_COLS, ["oid"]), EXAMPLE_COLS, (), ["oid"]).replace("WHERE NOT EXISTS (SELECT 1 FROM r u WHERE ", "WHERE NOT EXISTS (SELECT 1 FROM r u WHERE u.oid = t.oid AND "),
)

# ---- methods on fixtures

#: Method forms: options, and the partitioning columns per fixture where they need any.
METHODS: dict[str, dict] = {
    "simple": {"method": "simple"},
    "simple_grouped": {"method": "simple_grouped"},
    "sql_not_exists": {"method": "sql_not_exists"},
    "null_pattern": {"method": "null_pattern"},
    "null_pattern_levels": {"method": "null_pattern_levels"},
    "null_pattern_merge": {"method": "null_pattern_merge"},
    "pivot": {"method": "pivot"},
    "partition1": {"method": "partition", "inner": "simple"},
    "partition1_array": {"method": "partition", "inner": "array"},
    "partition1_np": {"method": "partition", "inner": "null_pattern"},
    "partition_k": {"method": "partition", "inner": "simple"},
    "auto": {"method": "auto"},
}
COLUMNS = {
    "gen2_5": ("k", ["c1", "c2"]), "crm1": ("nation", ["nation", "bal"]), "docs_meta": ("source", ["source", "sz"]),
    "cube4": ("l_linenumber", ["l_linenumber", "y"]), "wide_union": ("ck", ["ck", "ok"]),
}


def _options(method: str, fixture: str) -> dict:
    one, many = COLUMNS[fixture]
    return METHODS[method] | ({"partition_by": [one]} if method.startswith("partition1") else {"partition_by": many} if method == "partition_k" else {})


def _beta_sql(name: str) -> str:
    f = FIXTURES[name]
    return oracle.beta(duck(f.sql), f.cols, [f.key] if f.key else [])


def _beta(name: str, **options: object) -> Query:
    return lambda s, d: subsumption.remove_subsumed(load(s, d, name), list(FIXTURES[name].cols), **options)


for _name in COLUMNS:
    for _method in METHODS:
        # all pairs of the larger fixtures belong to the bench, not to a check
        if _method in ("simple", "simple_grouped", "sql_not_exists") and _name in ("gen2_5", "wide_union"):
            continue
        _add(f"beta_{_method}_{_name}", _beta(_name, **_options(_method, _name)), _beta_sql(_name))
_add("beta_naive_cube4", _beta("cube4", method="naive"), _beta_sql("cube4"))
# a chain of patterns: a rollup
ROLLUP = "SELECT l_returnflag, l_linestatus, CAST(l_linenumber AS BIGINT) AS l_linenumber FROM {lineitem} GROUP BY ROLLUP (l_returnflag, l_linestatus, l_linenumber)"
_RC = ["l_returnflag", "l_linestatus", "l_linenumber"]
_add("beta_ordered_rollup", lambda s, d: subsumption.remove_subsumed(select(s, d, ROLLUP), _RC, method="ordered"), oracle.beta(duck(ROLLUP), _RC))
for _name in ("gen1_1", "gen1_5", "gen1_10", "gen2_1", "gen2_10", "gen2_cols", "gen2_wide20", "gen2_wide40", "crm2", "crm3", "star_27", "pages_meta", "events_extract"):
    _add(f"beta_auto_{_name}", _beta(_name), _beta_sql(_name))
for _name in ("gen1_5", "gen2_wide20", "gen2_wide40"):
    _add(f"beta_partition1_{_name}", _beta(_name, method="partition", partition_by=["k"]), _beta_sql(_name))
for _c in FIXTURES["gen2_cols"].cols:
    _add(f"beta_by_{_c}_gen2_cols", _beta("gen2_cols", method="partition", partition_by=[_c]), _beta_sql("gen2_cols"))
for _c in FIXTURES["docs_meta"].cols:
    _add(f"beta_by_{_c}_docs_meta", _beta("docs_meta", method="partition", partition_by=[_c]), _beta_sql("docs_meta"))

for _c in ("line2", "sz"):
    _add(f"beta_partition1_survivors_{_c}_docs_meta", _beta("docs_meta", method="partition", partition_by=[_c], null_leg="survivors"), _beta_sql("docs_meta"))
_add("beta_partition1_np_survivors_docs_meta", _beta("docs_meta", method="partition", partition_by=["line2"], inner="null_pattern", null_leg="survivors"), _beta_sql("docs_meta"))
_add("beta_partition_k_survivors_docs_meta", _beta("docs_meta", method="partition", partition_by=["line2", "sz"], null_leg="survivors"), _beta_sql("docs_meta"))
for _c in ("c2", "c5"):
    _add(f"beta_partition1_survivors_{_c}_gen2_cols", _beta("gen2_cols", method="partition", partition_by=[_c], null_leg="survivors"), _beta_sql("gen2_cols"))
# no column identifies a tuple: the case for patterns
for _method in ("null_pattern", "pivot", "auto"):
    _add(f"beta_{_method}_gen2_5_nokey", _beta("gen2_5_nokey", method=_method), _beta_sql("gen2_5_nokey"))

# ---- unions


def people(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return select(s, d, PEOPLE_A), select(s, d, PEOPLE_B)


_PC = list(FIXTURES["people"].cols)
_PEOPLE = duck(FIXTURES["people"].sql)
_add("outer_union_people", lambda s, d: union.outer_union(*people(s, d)).select(_PC), f"SELECT DISTINCT * FROM ({_PEOPLE}) x")
_add("min_union_people", lambda s, d: union.minimum_union(*people(s, d)).select(_PC), _beta_sql("people"))
_add("min_union_pushed_people", lambda s, d: union.minimum_union(*people(s, d), strategy="push").select(_PC), _beta_sql("people"))
_THIRD = "SELECT DISTINCT CAST(n_nationkey AS BIGINT) AS nk, n_name AS nm, r_name AS rg FROM {nation} JOIN {region} ON n_regionkey = r_regionkey"
_THREE = f"SELECT nk, seg, bal, nm, CAST(NULL AS VARCHAR(32)) AS rg FROM ({FIXTURES['people'].sql}) p UNION SELECT nk, CAST(NULL AS VARCHAR(32)), CAST(NULL AS BIGINT), nm, rg FROM ({_THIRD}) q"
_add("min_union_three_way", lambda s, d: union.minimum_union(*people(s, d), select(s, d, _THIRD)).select(*_PC, "rg"), oracle.beta(duck(_THREE), [*_PC, "rg"], ["nk"]))
_OA = "SELECT CAST(c_custkey AS BIGINT) AS ck, c_mktsegment AS seg FROM {customer} WHERE c_custkey % 3 <> 0"
_OB = "SELECT CAST(o_custkey AS BIGINT) AS ck, CAST(o_orderkey AS BIGINT) AS ok, o_orderstatus AS st FROM {orders} WHERE o_custkey % 2 = 0"
_add("full_outer_via_minunion", lambda s, d: union.full_outer_via_minunion(select(s, d, _OA), select(s, d, _OB), ["ck"]).select("ck", "seg", "ok", "st"), f"SELECT coalesce(a.ck, b.ck) AS ck, seg, ok, st FROM ({duck(_OA)}) a FULL JOIN ({duck(_OB)}) b ON a.ck = b.ck")
_add("optional_orders", lambda s, d: union.optional(select(s, d, _OA), select(s, d, _OB), ["ck"]).select("ck", "seg", "ok", "st"), f"SELECT a.ck, seg, ok, st FROM ({duck(_OA)}) a LEFT JOIN ({duck(_OB)}) b ON a.ck = b.ck")

# ---- complementation

_E = FIXTURES["entities"]
_EC, _ES = list(_E.cols), duck(_E.sql)


def entities(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "entities")


_add("kappa_entities", lambda s, d: complement.merge_complements(entities(s, d).drop("tid"), _EC, within=["oid"]), oracle.kappa(_ES, _EC, ["oid"]))
_add(
    "kappa_drop_subsumed",
    lambda s, d: complement.merge_complements(entities(s, d).drop("tid"), _EC, within=["oid"], drop_subsumed=True),
    f"WITH q AS MATERIALIZED ({oracle.kappa(_ES, _EC, ['oid'])}) SELECT * FROM q t WHERE NOT EXISTS (SELECT 1 FROM q u WHERE u.oid = t.oid AND {oracle.below(_EC)})",
)
_ENT = f"SELECT min(tid) AS tid, oid, {', '.join(_EC)} FROM ({_ES}) x GROUP BY oid, {', '.join(_EC)}"
_EDGES = f"WITH r AS ({_ENT}) SELECT least(a.tid, b.tid) AS a, greatest(a.tid, b.tid) AS b FROM r a JOIN r b ON a.tid < b.tid AND {oracle.complementing(_EC, ['oid'])}"
_add("complement_edges", lambda s, d: complement.complement_edges(entities(s, d), _EC, "tid", ["oid"]), _EDGES)
_add(
    "maximal_sets",
    lambda s, d: complement.maximal_complementing_sets(entities(s, d), _EC, "tid", ["oid"]).select(F.size("members").cast("long").alias("n_members"), F.concat_ws(",", F.col("members").cast("array<string>")).alias("members")),
    f"""WITH RECURSIVE r AS ({_ENT}), e AS (SELECT a.tid AS a, b.tid AS b FROM r a JOIN r b ON a.tid <> b.tid AND {oracle.complementing(_EC, ['oid'])}), n AS (SELECT a, list(b) AS near FROM e GROUP BY a),
s(members, top) AS (SELECT [a], a FROM n UNION ALL SELECT list_append(s.members, e.b), e.b FROM s JOIN e ON e.a = s.top AND e.b > s.top JOIN n ON n.a = e.b WHERE list_has_all(n.near, s.members)),
m AS (SELECT members FROM s WHERE NOT EXISTS (SELECT 1 FROM e JOIN n ON n.a = e.b WHERE e.a = s.top AND list_has_all(n.near, s.members)) UNION ALL SELECT [tid] FROM r WHERE tid NOT IN (SELECT a FROM n))
SELECT CAST(len(members) AS BIGINT) AS n_members, array_to_string(members, ',') AS members FROM m""",
)
_add(
    "relation_graph",
    lambda s, d: complement.relation_graph(entities(s, d).groupBy("oid", *_EC).agg(F.min("tid").alias("tid")), _EC, "tid", ["oid"]),
    f"WITH r AS ({_ENT}) SELECT t.tid AS src, u.tid AS dst, 'subsumed_by' AS kind FROM r t JOIN r u ON t.oid = u.oid AND {oracle.below(_EC)} UNION ALL SELECT a.tid, b.tid, 'complements' FROM r a JOIN r b ON a.tid < b.tid AND {oracle.complementing(_EC, ['oid'])}",
)
_add("complement_union_people", lambda s, d: complement.complement_union(*people(s, d), within=["nk"]).select(_PC), oracle.kappa(_PEOPLE, [c for c in _PC if c != "nk"], ["nk"]))
_add("fuse_entities", lambda s, d: complement.fuse([entities(s, d).where("tid % 2 = 0").select("oid", "seg", "nk", "bal"), entities(s, d).where("tid % 2 = 1").select("oid", "nk", "st", "prio")], "oid", how="subsume").select("oid", "seg", "nk", "bal", "st", "prio"),
     oracle.beta(f"SELECT oid, seg, nk, bal, NULL::VARCHAR AS st, NULL::VARCHAR AS prio FROM ({_ES}) a WHERE tid % 2 = 0 UNION SELECT oid, NULL, nk, NULL, st, prio FROM ({_ES}) b WHERE tid % 2 = 1", ["oid", "seg", "nk", "bal", "st", "prio"], ["oid"]))
_add(
    "explain_subsumed",
    lambda s, d: subsumption.explain_subsumed(entities(s, d), _EC, "tid", ["oid"]),
    f"WITH r AS ({_ES}) SELECT t.tid AS victim, u.tid AS subsumer FROM r t JOIN r u ON t.oid = u.oid AND {oracle.below(_EC)}",
)
_add(
    "conflicts",
    lambda s, d: union.conflicts(entities(s, d), ["oid"], _EC),
    " UNION ALL ".join(f"SELECT oid, '{c}' AS \"column\", count(DISTINCT {c}) AS n_values FROM ({_ES}) x GROUP BY oid HAVING count(DISTINCT {c}) > 1" for c in _EC),
)

# ---- rewrite rules: both sides give the same, but for those marked

_CRM = FIXTURES["crm1"]
_CC = list(_CRM.cols)
_CRM_SQL = duck(_CRM.sql)
_CRM_B = _beta_sql("crm1")


def crm(s: SparkSession, d: str) -> algebra.Relation:
    return algebra.Relation.of(load(s, d, "crm1"), not_null=("seg", "nation"))


def _rule(name: str, build: Callable[[SparkSession, str], algebra.Relation], rules: list[str], sql: str, cols: list[str]) -> None:
    def side(optimized: bool) -> Query:
        def run(s: SparkSession, d: str) -> DataFrame:
            r = build(s, d)
            if optimized:
                r = r.optimized(rules)
                if not set(rules) & set(r.log):
                    raise ValueError(f"rules {rules} did not fire")
            return r.to_df(optimized=False, method="pivot").select(cols)

        return run

    _add(f"rule_{name}_lhs", side(False), sql)
    _add(f"rule_{name}_rhs", side(True), sql)


def _halves(s: SparkSession, d: str, domains: bool) -> tuple[algebra.Relation, algebra.Relation]:
    whole = load(s, d, "crm1")
    label = [{"seg": "first"}, {"seg": "second"}] if domains else [None, None]
    parts = [whole.where("seg < 'D'"), whole.where("seg >= 'D'")] if domains else [whole.where("bal % 2 = 0 or bal is null"), whole.where("bal % 2 <> 0")]
    a, b = (algebra.Relation.of(p, not_null=("seg", "nation"), domains=x) for p, x in zip(parts, label, strict=True))
    return a, b


_rule("01", lambda s, d: (lambda a, b: a.minimum_union(b))(*_halves(s, d, True)), ["01"], _CRM_B, _CC)
_rule("02", lambda s, d: (lambda a, b: a.minimum_union(b))(*_halves(s, d, False)), ["02"], _CRM_B, _CC)
_rule("04", lambda s, d: crm(s, d).beta().where(P.AnyOf((P.Compare("bal", ">", 3), P.OneOf("prio", ("1-URGENT", "2-HIGH"))))), ["04"], f"SELECT * FROM ({_CRM_B}) x WHERE bal > 3 OR prio IN ('1-URGENT', '2-HIGH')", _CC)
_SMALL = "SELECT DISTINCT r_name AS rn, CASE WHEN r_regionkey % 2 = 0 THEN 'e' END AS e FROM {region} UNION SELECT r_name, NULL FROM {region}"
_NATIONS = f"SELECT DISTINCT nation, bal, stat FROM ({_CRM.sql}) x"
_BN, _BS = oracle.beta(duck(_NATIONS), ["nation", "bal", "stat"], ["nation"]), oracle.beta(duck(_SMALL), ["rn", "e"], ["rn"])


def _pair(s: SparkSession, d: str) -> tuple[algebra.Relation, algebra.Relation]:
    return algebra.Relation.of(select(s, d, _NATIONS), not_null=("nation",)), algebra.Relation.of(select(s, d, _SMALL), not_null=("rn",))


_rule("05", lambda s, d: (lambda a, b: a.product(b).beta())(*_pair(s, d)), ["05"], f"SELECT nation, bal, stat, rn, e FROM ({_BN}) a, ({_BS}) b", ["nation", "bal", "stat", "rn", "e"])
_SIDE = f"SELECT DISTINCT stat, seg FROM ({_CRM.sql}) x"
_rule(
    "06",
    lambda s, d: _pair(s, d)[0].join(algebra.Relation.of(select(s, d, _SIDE), not_null=("seg",)), "stat").beta(),
    ["06"],
    oracle.beta(f"SELECT a.stat, nation, bal, seg FROM ({duck(_NATIONS)}) a JOIN ({duck(_SIDE)}) b ON a.stat = b.stat", ["stat", "nation", "bal", "seg"], ["nation"]),
    ["stat", "nation", "bal", "seg"],
)
_rule("07", lambda s, d: crm(s, d).beta().group([], top=("max", "bal"), kinds=("count_distinct", "prio")), ["07"], f"SELECT max(bal) AS top, count(DISTINCT prio) AS kinds FROM ({_CRM_SQL}) x", ["top", "kinds"])
_rule("08", lambda s, d: crm(s, d).group([], total=("sum", "bal")).beta(), ["08"], f"SELECT CAST(sum(bal) AS BIGINT) AS total FROM (SELECT DISTINCT * FROM ({_CRM_SQL}) y) x", ["total"])
_rule("09", lambda s, d: crm(s, d).beta().group(["nation"], top=("max", "bal")), ["09"], f"SELECT nation, max(bal) AS top FROM ({_CRM_SQL}) x GROUP BY nation", ["nation", "top"])
_rule("10", lambda s, d: crm(s, d).group(["nation"], total=("sum", "bal")).beta(), ["10"], f"SELECT nation, CAST(sum(bal) AS BIGINT) AS total FROM (SELECT DISTINCT * FROM ({_CRM_SQL}) y) x GROUP BY nation", ["nation", "total"])
_rule("11", lambda s, d: crm(s, d).beta().beta(), ["11"], _CRM_B, _CC)
_rule("D", lambda s, d: crm(s, d).distinct().beta(), ["D"], _CRM_B, _CC)
_CONST = f"SELECT DISTINCT 'x' AS one, nation, bal, stat FROM ({_CRM.sql}) x"
_rule("P", lambda s, d: algebra.Relation.of(select(s, d, _CONST), not_null=("one", "nation"), constant=("one",)).beta(), ["P"], oracle.beta(duck(_CONST), ["one", "nation", "bal", "stat"], ["nation"]), ["one", "nation", "bal", "stat"])
# a filter that accepts NULL stays above the removal: below it the result differs
_add("rule_03_lhs", lambda s, d: crm(s, d).beta().where(P.IsMissing("bal")).to_df(method="pivot").select(_CC), f"SELECT * FROM ({_CRM_B}) x WHERE bal IS NULL")
_add("rule_03_rhs_differs", lambda s, d: crm(s, d).where(P.IsMissing("bal")).beta().to_df(method="pivot").select(_CC), oracle.beta(f"SELECT * FROM ({_CRM_SQL}) y WHERE bal IS NULL", _CC, ["nation"]))
_add("rule_04_not_coalesce", lambda s, d: crm(s, d).beta().where(P.Sql("coalesce(bal, 0) = 0", ("bal",))).to_df(method="pivot").select(_CC), f"SELECT * FROM ({_CRM_B}) x WHERE coalesce(bal, 0) = 0")

# ---- measures

_D = FIXTURES["docs_meta"]
_DC, _DS = list(_D.cols), f"SELECT DISTINCT {', '.join(_D.cols)} FROM ({duck(_D.sql)}) x"


def docs_meta(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "docs_meta")


_PATTERN = " || ".join(f"CASE WHEN {c} IS NULL THEN '0' ELSE '1' END" for c in _DC)
_LOW = " AND ".join(f"(substr(a.pattern, {i}, 1) = '0' OR substr(b.pattern, {i}, 1) = '1')" for i in range(1, len(_DC) + 1))
_add("pattern_stats", lambda s, d: costs.pattern_stats(docs_meta(s, d), _DC), f"WITH p AS (SELECT {_PATTERN} AS pattern, count(*) AS n FROM ({_DS}) x GROUP BY 1) SELECT a.pattern, a.n AS n_rows, CAST(coalesce(sum(b.n), 0) AS BIGINT) AS n_above FROM p a LEFT JOIN p b ON a.pattern <> b.pattern AND {_LOW} GROUP BY a.pattern, a.n")


def _per_column(select_: str) -> str:
    return " UNION ALL ".join(select_.replace("@", c) for c in _DC)


_FREQ = "(SELECT coalesce(max(n), 0) FROM (SELECT count(*) AS n FROM r WHERE @ IS NOT NULL GROUP BY @) f)"
_add("column_profiles", lambda s, d: costs.column_profiles(docs_meta(s, d).select(_DC).distinct(), _DC), f"WITH r AS ({_DS}) " + _per_column(f"SELECT '@' AS name, count(*) AS n, count(DISTINCT @) AS n_distinct, count(*) - count(@) AS n_null, {_FREQ} AS max_frequency FROM r"))
_add("partition_histogram", lambda s, d: costs.partition_histogram(docs_meta(s, d), _DC), f"WITH r AS ({_DS}) " + _per_column(f"SELECT '@' AS \"column\", count(DISTINCT @) AS n_partitions, count(*) - count(@) AS null_size, {_FREQ} AS peak FROM r"))
_NULL_SUM = " + ".join(f"({c} IS NULL)::INT" for c in _DC)
_add("describe_relation", lambda s, d: costs.describe_relation(docs_meta(s, d), _DC), f"SELECT n AS n_rows, 6::BIGINT AS n_columns, z / (n * 6) AS null_share, k AS n_kept, (n - k) / n AS subsumed_share FROM (SELECT count(*) AS n, CAST(sum({_NULL_SUM}) AS DOUBLE) AS z FROM ({_DS}) x) a, (SELECT count(*) AS k FROM ({_beta_sql('docs_meta')}) y) b")


def _cost_sql(by: list[str]) -> str:
    full = " AND ".join(f"{c} IS NULL" for c in by)
    holds = " AND ".join(f"(t.{c} IS NULL OR t.{c} = u.{c})" for c in by)
    more = " OR ".join(f"(t.{c} IS NULL AND u.{c} IS NOT NULL)" for c in by)
    return (
        f"WITH r AS ({_DS}), p AS (SELECT {', '.join(by)}, count(*) AS s FROM r GROUP BY {', '.join(by)}), "
        f"i AS (SELECT CAST(coalesce(sum(CASE WHEN {full} THEN s * (s - 1) END), 0) AS BIGINT) AS null_term, CAST(coalesce(sum(CASE WHEN NOT ({full}) THEN s * (s - 1) END), 0) AS BIGINT) AS within_term FROM p), "
        f"c AS (SELECT CAST(coalesce(sum(t.s * u.s), 0) AS BIGINT) AS cross_term FROM p t JOIN p u ON {holds} AND ({more})) "
        "SELECT null_term, within_term, cross_term, null_term + within_term + cross_term AS total FROM i, c"
    )


_add("partition_cost_1", lambda s, d: costs.partition_cost(docs_meta(s, d), _DC, ["line2"]), _cost_sql(["line2"]))
_add("partition_cost_k", lambda s, d: costs.partition_cost(docs_meta(s, d), _DC, ["source", "line2", "sz"]), _cost_sql(["source", "line2", "sz"]))
for _k in range(1, 7):
    _add(
        f"enumerate_k{_k}",
        lambda s, d, k=_k: costs.enumerate_partitions(docs_meta(s, d), _DC, k),
        " UNION ALL ".join(f"SELECT '{'+'.join(by)}' AS columns, total FROM ({_cost_sql(list(by))}) q" for by in combinations(_DC, _k)),
    )


def _greedy(score: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        found = costs.profile(docs_meta(s, d).select(_DC).distinct(), _DC)
        rows = [(c, float(round(planner.greedy_score(p, score), 3))) for c, p in found.items()]
        return s.createDataFrame(rows, "name string, score double")

    return run


for _score in ("printed", "full"):
    _across = "(n_distinct + (n_null > 0)::INT) * n_null" if _score == "printed" else "(n - n_null) * n_null"
    _add(
        f"greedy_columns_{_score}",
        _greedy(_score),
        f"SELECT name, CASE WHEN n_null = 0 AND n_distinct = n THEN 0.0::DOUBLE ELSE round(CAST(n_null * greatest(n_null - 1, 0) AS DOUBLE) + n_distinct * each * greatest(each - 1, 0) + {_across}, 3) END AS score "
        f"FROM (SELECT *, CASE WHEN n_distinct = 0 THEN 0.0 ELSE CAST(n - n_null AS DOUBLE) / n_distinct END AS each FROM ({SQL['column_profiles']}) p) q",
    )


def best_vs_greedy(s: SparkSession, d: str) -> DataFrame:
    """Per number of columns: least, greatest and mean comparisons, those of the greedy choice, and their ratio to the least."""
    r = docs_meta(s, d).select(_DC).distinct()
    found, rows = costs.profile(r, _DC), []
    for k in range(1, len(_DC) + 1):
        totals = {x["columns"]: x["total"] for x in costs.enumerate_partitions(r, _DC, k).collect()}
        chosen = set(planner.greedy_columns(found, k))
        own = next(v for c, v in totals.items() if set(c.split("+")) == chosen)
        rows.append((k, min(totals.values()), max(totals.values()), sum(totals.values()) / len(totals), own, own / max(1, min(totals.values()))))
    return s.createDataFrame(rows, "k int, best long, worst long, average double, greedy long, ratio double")


_CHOICES = " UNION ALL ".join(f"SELECT {len(by)} AS k, '{'+'.join(by)}' AS columns, total FROM ({_cost_sql(list(by))}) q" for n in range(1, len(_DC) + 1) for by in combinations(_DC, n))
_PLACES = ", ".join(f"('{c}', {i})" for i, c in enumerate(_DC))
_add(
    "best_vs_greedy", best_vs_greedy,
    f"WITH cost AS MATERIALIZED ({_CHOICES}), places(name, place) AS (VALUES {_PLACES}), "
    f"ranked AS (SELECT name, place, row_number() OVER (ORDER BY score, name) AS n FROM ({SQL['greedy_columns_full']}) g JOIN places USING (name)), "
    "chosen AS (SELECT k, string_agg(name, '+' ORDER BY place) AS columns FROM ranked JOIN (SELECT DISTINCT k FROM cost) c ON n <= k GROUP BY k) "
    "SELECT *, greedy / greatest(1, best) AS ratio FROM (SELECT CAST(cost.k AS INTEGER) AS k, min(total) AS best, max(total) AS worst, avg(total) AS average, max(CASE WHEN cost.columns = chosen.columns THEN total END) AS greedy FROM cost JOIN chosen ON cost.k = chosen.k GROUP BY cost.k) x",
)

# ---- around

_add("cube_beta", _beta("cube4"), _beta_sql("cube4"))
_add("rollup_beta", lambda s, d: subsumption.remove_subsumed(select(s, d, ROLLUP), _RC), oracle.beta(duck(ROLLUP), _RC))
_add(
    "topk_informative",
    lambda s, d: union.most_informative(entities(s, d).drop("tid").distinct(), ["oid"], _EC, 2).select("oid", *_EC),
    f"SELECT oid, {', '.join(_EC)} FROM (SELECT *, row_number() OVER (PARTITION BY oid ORDER BY {' + '.join(f'({c} IS NULL)::INT' for c in _EC)}, {', '.join(f'{c} NULLS LAST' for c in _EC)}) AS n FROM (SELECT DISTINCT oid, {', '.join(_EC)} FROM ({_ES}) x) y) z WHERE n <= 2",
)
_add(
    "resolve_latest",
    lambda s, d: union.resolve(entities(s, d), ["oid"], {"seg": "latest", "bal": "max", "st": "vote", "prio": "longest"}, latest_by="tid"),
    f"SELECT oid, max_by(seg, tid) FILTER (WHERE seg IS NOT NULL) AS seg, max(bal) AS bal, (SELECT st FROM ({_ES}) y WHERE y.oid = x.oid AND st IS NOT NULL GROUP BY st ORDER BY count(*) DESC, st LIMIT 1) AS st, "
    f"(SELECT prio FROM ({_ES}) y WHERE y.oid = x.oid AND prio IS NOT NULL ORDER BY length(prio) DESC, prio DESC LIMIT 1) AS prio FROM ({_ES}) x GROUP BY oid",
)


def asof_events(s: SparkSession, d: str) -> DataFrame:
    """Each event with the value of its user's last purchase before or at it."""
    from pyspark.sql import Window

    from nullfuse.sources.tables import table

    events = table(s, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp_ntz").alias("ts"), "event_type", "value")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return events.select("event_id", "user_id", F.last(F.when(F.col("event_type") == "purchase", F.col("value")), ignorenulls=True).over(w).alias("last_value"))


_add(
    "asof_events", asof_events,
    "SELECT event_id, user_id, last_value(CASE WHEN event_type = 'purchase' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_value FROM events",
)


def windowed_events(s: SparkSession, d: str) -> DataFrame:
    from nullfuse.sources.tables import table
    from nullfuse.streaming.windows import windowed_subsumption

    events = table(s, d, "events").select(F.col("ts").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", F.when(F.col("value") >= 10, F.floor("value")).alias("v"))
    return windowed_subsumption(events, "ts", ["user_id"], ["event_type", "v"], "1 day").select(F.col("window_start").cast("timestamp_ntz").alias("day"), "user_id", "event_type", "v")


_EV = "SELECT DISTINCT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, CAST(user_id AS BIGINT) AS user_id, event_type, CASE WHEN value >= 10 THEN CAST(floor(value) AS BIGINT) END AS v FROM events"
_add("windowed_events", windowed_events, f"WITH r AS ({_EV}) SELECT * FROM r t WHERE NOT EXISTS (SELECT 1 FROM r u WHERE u.day = t.day AND {oracle.below(['user_id', 'event_type', 'v'], ['user_id', 'event_type'])})")


def sessionize_events(s: SparkSession, d: str) -> DataFrame:
    """Each event with the number of its user's session; a session ends after a day without events."""
    from pyspark.sql import Window

    from nullfuse.sources.tables import table

    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    events = table(s, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp_ntz").alias("ts"))
    fresh = events.withColumn("fresh", (F.col("ts") > F.lag("ts").over(w) + F.expr("interval 1 day")).cast("bigint"))
    return fresh.select("event_id", "user_id", F.coalesce(F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)), F.lit(0)).alias("session"))


_add(
    "sessionize_events", sessionize_events,
    "SELECT event_id, user_id, CAST(coalesce(sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 0) AS BIGINT) AS session "
    "FROM (SELECT event_id, user_id, ts, (ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 DAY)::INT AS fresh FROM events) e",
)


def _days(c: str) -> F.Column:
    return F.datediff(F.col(c), F.lit("1970-01-01")).cast("long")


def range_join_balances(s: SparkSession, d: str) -> DataFrame:
    """Customers whose balance lies within 20 of a supplier's, or, for every tenth supplier, within 500."""
    from nullfuse.sources.tables import table

    reach = F.when(F.col("s_suppkey") % 10 == 0, 500.0).otherwise(20.0)
    bands = table(s, d, "supplier").select("s_suppkey", (F.col("s_acctbal") - reach).alias("low"), (F.col("s_acctbal") + reach).alias("high"))
    return joins.range_join(table(s, d, "customer").select("c_custkey", "c_acctbal"), bands, "c_acctbal", "low", "high").select("s_suppkey", "c_custkey")


_BAND = "CASE WHEN s_suppkey % 10 = 0 THEN 500.0::DOUBLE ELSE 20.0::DOUBLE END"
_add("range_join_balances", range_join_balances, f"SELECT s_suppkey, c_custkey FROM supplier JOIN customer ON c_acctbal >= s_acctbal - {_BAND} AND c_acctbal <= s_acctbal + {_BAND}")


def overlapping_orders(s: SparkSession, d: str) -> DataFrame:
    """Pairs of a customer's orders whose spans from order to last shipment overlap."""
    from nullfuse.sources.tables import table

    shipped = table(s, d, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.max(_days("l_shipdate")).alias("last"))
    spans = table(s, d, "orders").join(shipped, "o_orderkey").select("o_custkey", F.col("o_orderkey").alias("a"), _days("o_orderdate").alias("a_from"), F.col("last").alias("a_to"))
    others = spans.select("o_custkey", F.col("a").alias("b"), F.col("a_from").alias("b_from"), F.col("a_to").alias("b_to"))
    return joins.overlap_join(spans, others, ("a_from", "a_to"), ("b_from", "b_to"), ["o_custkey"]).where("a < b").select("o_custkey", "a", "b")


_add(
    "overlapping_orders", overlapping_orders,
    "WITH s AS (SELECT o_custkey, o_orderkey, CAST(o_orderdate AS DATE) AS f, t FROM orders JOIN (SELECT l_orderkey, max(CAST(l_shipdate AS DATE)) AS t FROM lineitem GROUP BY l_orderkey) l ON l_orderkey = o_orderkey WHERE CAST(o_orderdate AS DATE) <= t) "
    "SELECT x.o_custkey, x.o_orderkey AS a, y.o_orderkey AS b FROM s x JOIN s y ON x.o_custkey = y.o_custkey AND x.o_orderkey < y.o_orderkey AND x.f <= y.t AND y.f <= x.t",
)


def last_orders(s: SparkSession, d: str) -> DataFrame:
    """Each customer with the three last orders, customers without any included."""
    from nullfuse.sources.tables import table

    orders = table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey", "o_orderdate")
    return joins.lateral_first(table(s, d, "customer").select("c_custkey"), orders, ["c_custkey"], [F.desc("o_orderdate"), F.asc("o_orderkey")], 3, outer=True).select("c_custkey", "o_orderkey")


_add("last_orders", last_orders, "SELECT c_custkey, o_orderkey FROM customer LEFT JOIN (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC, o_orderkey) AS n FROM orders) o ON o_custkey = c_custkey AND n <= 3")


def windowed_merges(s: SparkSession, d: str) -> DataFrame:
    """Complementing extracts of a user's events merged within each day."""
    from nullfuse.sources.tables import table
    from nullfuse.streaming.windows import windowed_complementation

    part = F.col("event_id") % 3
    events = table(s, d, "events").select(
        F.col("ts").cast("timestamp_ntz").alias("ts"), "user_id",
        F.when(part != 0, F.col("event_type")).alias("kind"), F.when(part != 1, F.floor("value")).alias("v"), F.when(part != 2, F.hour("ts").cast("bigint")).alias("h"),
    )
    return windowed_complementation(events, "ts", ["user_id"], ["kind", "v", "h"], "1 day").select(F.col("window_start").cast("timestamp_ntz").alias("day"), "user_id", "kind", "v", "h")


_EXTRACTS = (
    "SELECT DISTINCT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, user_id, CASE WHEN event_id % 3 <> 0 THEN event_type END AS kind, "
    "CASE WHEN event_id % 3 <> 1 THEN CAST(floor(value) AS BIGINT) END AS v, CASE WHEN event_id % 3 <> 2 THEN CAST(hour(ts) AS BIGINT) END AS h FROM events"
)
_add("windowed_merges", windowed_merges, oracle.kappa(_EXTRACTS, ["kind", "v", "h"], ["day", "user_id"]))


def beta_as_except(s: SparkSession, d: str) -> DataFrame:
    """All tuples except the victims."""
    r = load(s, d, "crm1").select(_CC).distinct()
    named = r.withColumn("id", F.struct(*_CC))
    victims = subsumption.explain_subsumed(named, _CC, "id").select("victim.*")
    return r.exceptAll(victims.distinct())


_add("beta_as_except", beta_as_except, _CRM_B)
_add(
    "unpivot_values",
    lambda s, d: load(s, d, "crm2").unpivot(["prio", "st"], ["yr", "mo", "amt"], "name", "value").where("value is not null").groupBy("name").agg(F.count("*").alias("n"), F.count_distinct("value").alias("n_values")),
    " UNION ALL ".join(f"SELECT '{c}' AS name, count({c}) AS n, count(DISTINCT {c}) AS n_values FROM ({duck(FIXTURES['crm2'].sql)}) x" for c in ("yr", "mo", "amt")),
)
_add(
    "object_ids",
    lambda s, d: complement.assign_object_id(load(s, d, "pages_meta"), ["host"]).groupBy("oid").agg(F.count("*").alias("n"), F.min("host").alias("host")).select("host", "n"),
    f"SELECT min(host) AS host, count(*) AS n FROM ({duck(FIXTURES['pages_meta'].sql)}) x GROUP BY lower(trim(host))",
)


def entry(spark: SparkSession, sf_dir: str = "/root/testdata/sf0.001") -> DataFrame:
    """Minimum union of the people sources, rewritten and with chosen methods."""
    a, b = (algebra.Relation.of(x, not_null=("nk",)) for x in people(spark, sf_dir))
    return a.minimum_union(b).to_df()
