"""Complementation: merging tuples that fill each other's gaps.

Two tuples complement each other if no column differs, they share a value and each
has one that the other lacks. Sets of tuples that pairwise complement and can't
grow are merged; a tuple may be in several.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nullfuse.functions.tuples import merge_columns, of
from nullfuse.operators.components import connected_components
from nullfuse.operators.relation import MASK, fusion_columns, words_of
from nullfuse.operators.relation import prepared as _prepared
from nullfuse.operators.subsumption import remove_subsumed
from nullfuse.operators.union import outer_union
from nullfuse.shipping import ship
from nullfuse.storage import materialize

TID = "__tid"
OBJECT = "__object"


class TooManySets(ValueError):
    """A component is larger, or has more maximal sets, than allowed."""


def _numbered(df: DataFrame, cols: list[str], within: list[str], lineage: str | None) -> DataFrame:
    t = _prepared(df, cols, within, lineage, True)
    # written once: the numbers must not change between uses
    return materialize(t.withColumn(TID, F.monotonically_increasing_id()))


def _edges(t: DataFrame, cols: list[str], within: list[str], count_within: bool) -> DataFrame:
    """(a, b) with a < b, and a hash of ``within`` if there is any, for each complementing pair. Tuples meet under their values, and a
    pair counts under its first common column only."""
    words = words_of(t)
    ids = F.array(*(F.when(of(None, c).isNotNull(), F.struct(F.lit(i).alias("i"), F.xxhash64(of(None, c)).alias("h"))) for i, c in enumerate(cols)))
    if count_within and within:
        meet = t.withColumn("__p", F.struct(F.lit(-1).alias("i"), F.lit(0).cast("long").alias("h")))
    else:
        meet = t.select("*", F.explode(F.filter(ids, lambda x: x.isNotNull())).alias("__p"))
    meet = meet.select(*within, *cols, *words, TID, "__p")
    a, b = meet.alias("a"), meet.alias("b")
    same = [of("a", c).eqNullSafe(of("b", c)) for c in within]
    shared = [of("a", w).bitwiseAND(of("b", w)) for w in words]
    first = []
    if not (count_within and within):
        for i, w in enumerate(shared):
            low = F.log2(w.bitwiseAND(-w).cast("double")).cast("int") + 62 * i
            first.append(F.when(w != 0, low))
    one_way = reduce(lambda p, q: p | q, (s != of("a", w) for s, w in zip(shared, words, strict=True)))
    other_way = reduce(lambda p, q: p | q, (s != of("b", w) for s, w in zip(shared, words, strict=True)))
    fits = [of("a", c).isNull() | of("b", c).isNull() | (of("a", c) == of("b", c)) for c in cols]
    where = [F.coalesce(*first) == of("a", "__p")["i"]] if first else []
    on: Column = reduce(lambda p, q: p & q, [*same, of("a", "__p")["i"] == of("b", "__p")["i"], of("a", "__p")["h"] == of("b", "__p")["h"], of("a", TID) < of("b", TID), *where, one_way, other_way, *fits])
    inside = [F.xxhash64(*(of("a", c) for c in within)).alias(OBJECT)] if within else []
    return a.join(b, on).select(of("a", TID).alias("a"), of("b", TID).alias("b"), *inside)


def complement_edges(df: DataFrame, cols: Sequence[str], id_col: str, within: Sequence[str] = (), count_within: bool = False) -> DataFrame:
    """(a, b), least ids of complementing distinct tuples, a < b."""
    chosen = fusion_columns(df, cols, within, (id_col,))
    t = _numbered(df, chosen, list(within), id_col)
    edges = _edges(t, chosen, list(within), count_within)
    names = t.select(TID, F.element_at(F.col(f"__carry.`{id_col}`"), 1).alias("id"))
    joined = edges.join(names.select(F.col(TID).alias("a"), F.col("id").alias("x")), "a").join(names.select(F.col(TID).alias("b"), F.col("id").alias("y")), "b")
    return joined.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))


def maximal_cliques(edges: Sequence[tuple[int, int]], max_sets: int) -> list[list[int]]:
    """All maximal cliques of a graph, by branching around a pivot with most candidates."""
    near: dict[int, set[int]] = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    found: list[list[int]] = []
    stack: list[tuple[list[int], set[int], set[int]]] = [([], set(near), set())]
    while stack:
        clique, open_, closed = stack.pop()
        if not open_ and not closed:
            found.append(sorted(clique))
            if len(found) > max_sets:
                raise TooManySets(f"more than {max_sets} maximal sets around tuple {min(near)}")
            continue
        if not open_:
            continue
        pivot = max(sorted(open_ | closed), key=lambda v: len(near[v] & open_))
        for v in sorted(open_ - near[pivot]):
            stack.append(([*clique, v], open_ & near[v], closed & near[v]))
            open_ = open_ - {v}
            closed = closed | {v}
    return found


def _alike(x: object, y: object) -> bool:
    return x == y or (x != x and y != y)


def merge_tuples(rows: Sequence[tuple], max_sets: int = 200_000) -> list[tuple]:
    """The distinct tuples of one group with every maximal complementing set merged, for groups that
    one task holds anyway. NaN is a value equal to itself; more than ``max_sets`` sets raise."""
    rows = list(dict.fromkeys(rows))
    edges = []
    for j, y in enumerate(rows):
        for i, x in enumerate(rows[:j]):
            held = [(a is not None, b is not None) for a, b in zip(x, y, strict=True)]
            if (True, True) in held and (True, False) in held and (False, True) in held and all(a is None or b is None or _alike(a, b) for a, b in zip(x, y, strict=True)):
                edges.append((i, j))
    sets = maximal_cliques(edges, max_sets) if edges else []
    merged = [tuple(next((rows[i][c] for i in s if rows[i][c] is not None), None) for c in range(len(rows[0]))) for s in sets]
    paired = {i for e in edges for i in e}
    return list(dict.fromkeys([*merged, *(r for i, r in enumerate(rows) if i not in paired)]))


def _sets(t: DataFrame, cols: list[str], within: list[str], count_within: bool, max_component: int, max_sets: int) -> DataFrame:
    """(set_id, tid): members of the maximal complementing sets of two tuples or more."""
    ship(t.sparkSession)
    edges = materialize(_edges(t, cols, within, count_within))
    grouped = None
    if within:  # an object bounds its components: no rounds, unless one is too large to be held whole
        sizes = edges.select(OBJECT, F.explode(F.array("a", "b")).alias("node")).distinct().groupBy(OBJECT).count()
        if sizes.where(F.col("count") > max_component).isEmpty():
            grouped = edges.select(F.col(OBJECT).alias("root"), "a", "b")
    if grouped is None:
        roots = materialize(connected_components(edges).withColumnRenamed("node", "a"))
        large = roots.groupBy("root").count().orderBy(F.desc("count"), "root").first()
        if large and large["count"] > max_component:  # before any worker loads a component
            raise TooManySets(f"{large['count']} tuples hang together around tuple {large['root']}; at most {max_component} are allowed")
        grouped = edges.join(roots, "a").select("root", "a", "b")

    def cliques(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple[int, int, int]] = []
            for row in batch.to_pylist():
                sets = maximal_cliques([(e["a"], e["b"]) for e in row["pairs"]], max_sets)
                out += [(row["root"], i, v) for i, s in enumerate(sets) for v in s]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], pa.int64()) for i in range(3)], ["root", "number", TID])

    pairs = grouped.groupBy("root").agg(F.collect_list(F.struct("a", "b")).alias("pairs"))  # at most max_component tuples
    return pairs.mapInArrow(cliques, f"root long, number long, {TID} long")


def maximal_complementing_sets(df: DataFrame, cols: Sequence[str], id_col: str, within: Sequence[str] = (), count_within: bool = False, max_component: int = 5000, max_sets: int = 200_000) -> DataFrame:
    """(members): sorted least ids of each maximal complementing set, single tuples included."""
    chosen = fusion_columns(df, cols, within, (id_col,))
    t = _numbered(df, chosen, list(within), id_col)
    sets = materialize(_sets(t, chosen, list(within), count_within, max_component, max_sets))
    names = t.select(TID, F.element_at(F.col(f"__carry.`{id_col}`"), 1).alias("id"))
    many = sets.join(names, TID).groupBy("root", "number").agg(F.array_sort(F.collect_list("id")).alias("members")).select("members")
    return many.unionByName(names.join(sets, TID, "left_anti").select(F.array("id").alias("members")))


def merge_complements(
    df: DataFrame,
    cols: Sequence[str] | None = None,
    *,
    within: Sequence[str] = (),
    count_within: bool = False,
    lineage: str | None = None,
    carry: Sequence[str] = (),
    drop_subsumed: bool = False,
    max_component: int = 5000,
    max_sets: int = 200_000,
) -> DataFrame:
    """Replace every maximal complementing set by its merged tuple, as a set of tuples.

    ``within`` restricts pairs to equal values there (not counted as a common value unless
    ``count_within``). With ``lineage`` the result has that column as an array of the
    sorted ids of each merged set; sets that give one tuple are put together as arrays
    of arrays. ``drop_subsumed`` removes subsumed results as well. A component above
    ``max_component`` tuples or ``max_sets`` sets raises; nothing is cut off.
    """
    carry = [*carry, *([lineage] if lineage else [])]
    chosen = fusion_columns(df, cols, within, carry)
    within = list(within)
    t = _numbered(df, chosen, within, lineage)
    sets = materialize(_sets(t, chosen, within, count_within, max_component, max_sets))
    members = sets.join(t, TID)
    keys = [of(None, c) for c in within]
    ids = [F.array_sort(F.flatten(F.collect_list(F.col(f"__carry.`{lineage}`")))).alias(lineage)] if lineage else []
    merged = members.groupBy("root", "number", *keys).agg(*merge_columns(chosen), *ids).drop("root", "number")
    alone = t.join(sets, TID, "left_anti").select(*keys, *(of(None, c) for c in chosen), *([F.col(f"__carry.`{lineage}`").alias(lineage)] if lineage else []))
    out = merged.unionByName(alone)
    if lineage:
        out = out.groupBy(*keys, *(of(None, c) for c in chosen)).agg(F.array_sort(F.collect_set(lineage)).alias(lineage))
    else:
        out = out.distinct()
    if drop_subsumed:
        return remove_subsumed(out, chosen, within=within, carry=[lineage] if lineage else (), method="pivot")
    return out.select(*[c for c in df.columns if c in out.columns])


def complement_union(*dfs: DataFrame, nary: bool = True, **options: object) -> DataFrame:
    """Outer union with complements merged: over all relations at once, or one after the other
    (``nary=False``), which can differ."""
    if nary or len(dfs) < 2:
        return merge_complements(outer_union(*dfs), **options)
    return reduce(lambda a, b: merge_complements(outer_union(a, b), **options), dfs)


def relation_graph(df: DataFrame, cols: Sequence[str], id_col: str, within: Sequence[str] = ()) -> DataFrame:
    """(src, dst, kind): src subsumed_by dst, and complements with src < dst, between ids of distinct tuples."""
    from nullfuse.operators.subsumption import explain_subsumed

    below = explain_subsumed(df, cols, id_col, within).select(F.col("victim").alias("src"), F.col("subsumer").alias("dst"), F.lit("subsumed_by").alias("kind"))
    pairs = complement_edges(df, cols, id_col, within).select(F.col("a").alias("src"), F.col("b").alias("dst"), F.lit("complements").alias("kind"))
    return below.unionByName(pairs)


def fuse(sources: Sequence[DataFrame], object_id: str | None = None, rename: Sequence[dict] | None = None, how: str = "subsume", **options: object) -> DataFrame:
    """Outer union of sources, then ``subsume``, ``complement`` or ``both`` within equal object ids."""
    union = outer_union(*sources, rename=rename)
    within = [object_id] if object_id else []
    if how == "subsume":
        return remove_subsumed(union, within=within, **options)
    if how in ("complement", "both"):
        return merge_complements(union, within=within, drop_subsumed=how == "both", **options)
    raise ValueError("how is subsume, complement or both")


def assign_object_id(df: DataFrame, keys: Sequence[str], name: str = "oid") -> DataFrame:
    """An object id from normalised key columns: equal keys (trimmed, lower case) are one object; NULL keys none."""
    parts = [F.lower(F.trim(of(None, c).cast("string"))) for c in keys]
    return df.withColumn(name, F.when(reduce(lambda a, b: a & b, (p.isNotNull() for p in parts)), F.xxhash64(*parts)))
