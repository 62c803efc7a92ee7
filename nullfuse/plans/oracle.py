"""DuckDB SQL for the results of the operators, by their definitions."""

from __future__ import annotations

from collections.abc import Sequence


def _nulls(alias: str, cols: Sequence[str]) -> str:
    return " + ".join(f"({alias}.{c} IS NULL)::INT" for c in cols)


def below(cols: Sequence[str], within: Sequence[str] = (), small: str = "t", big: str = "u") -> str:
    """Condition that big subsumes small; columns of ``within`` never hold NULL."""
    same = [f"{small}.{c} = {big}.{c}" for c in within]
    held = [f"({small}.{c} IS NULL OR {small}.{c} = {big}.{c})" for c in cols if c not in within]
    return " AND ".join([*same, *held, f"{_nulls(big, cols)} < {_nulls(small, cols)}"])


def beta(relation: str, cols: Sequence[str], within: Sequence[str] = (), extra: Sequence[str] = ()) -> str:
    """Tuples of a relation (a query) that no other subsumes."""
    names = ", ".join([*extra, *cols])
    return f"WITH r AS (SELECT DISTINCT {names} FROM ({relation}) x) SELECT {names} FROM r t WHERE NOT EXISTS (SELECT 1 FROM r u WHERE {below(cols, within)})"


def complementing(cols: Sequence[str], within: Sequence[str], a: str = "a", b: str = "b") -> str:
    fits = [f"({a}.{c} IS NULL OR {b}.{c} IS NULL OR {a}.{c} = {b}.{c})" for c in cols]
    both = " OR ".join(f"{a}.{c} = {b}.{c}" for c in cols)
    one = " OR ".join(f"({a}.{c} IS NOT NULL AND {b}.{c} IS NULL)" for c in cols)
    two = " OR ".join(f"({a}.{c} IS NULL AND {b}.{c} IS NOT NULL)" for c in cols)
    return " AND ".join([*(f"{a}.{c} = {b}.{c}" for c in within), *fits, f"({both})", f"({one})", f"({two})"])


def kappa(relation: str, cols: Sequence[str], within: Sequence[str]) -> str:
    """Merged maximal complementing sets: grown member by member along sorted ids."""
    keys, names = ", ".join(within), ", ".join(cols)
    prefix = f"{keys}, " if within else ""
    grouped = ", ".join([*(f"r.{c}" for c in within), *(f"max(r.{c}) AS {c}" for c in cols)])
    return f"""WITH RECURSIVE d AS (SELECT DISTINCT {prefix}{names} FROM ({relation}) x),
r AS (SELECT row_number() OVER (ORDER BY {prefix}{names}) AS id, * FROM d),
e AS (SELECT a.id AS a, b.id AS b FROM r a JOIN r b ON a.id <> b.id AND {complementing(cols, within)}),
n AS (SELECT a, list(b) AS near FROM e GROUP BY a),
s(members, top) AS (
  SELECT [a], a FROM n UNION ALL
  SELECT list_append(s.members, e.b), e.b FROM s JOIN e ON e.a = s.top AND e.b > s.top JOIN n ON n.a = e.b WHERE list_has_all(n.near, s.members)
),
m AS (SELECT members FROM s WHERE NOT EXISTS (SELECT 1 FROM e JOIN n ON n.a = e.b WHERE e.a = s.top AND list_has_all(n.near, s.members))),
g AS (SELECT members, unnest(members) AS id FROM m),
k AS (SELECT {grouped} FROM g JOIN r ON r.id = g.id GROUP BY {', '.join(['members', *(f'r.{c}' for c in within)])})
SELECT DISTINCT {prefix}{names} FROM (SELECT {prefix}{names} FROM k UNION ALL SELECT {prefix}{names} FROM r WHERE id NOT IN (SELECT a FROM n)) z"""
