"""Removal of subsumed tuples: exact methods, from pairwise baselines to pattern and partition plans.

A removed tuple's subsumer may itself be removed, but then a surviving one covers
both, so all methods decide in one pass and agree. Costs below are in tuples n,
fusion columns m and NULL patterns p.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nullfuse.functions.tuples import WORD, covers, of, subsumes
from nullfuse.operators.relation import CARRY, MASK, NULLS, finished, fusion_columns, prepared, words_of
from nullfuse.shipping import ship
from nullfuse.storage import materialize

#: Rows up to which all pairs are compared where no column gives a key.
PAIRWISE_ROWS = 200_000
#: Victims of a group that one task compares with the whole group.
BLOCK_ROWS = 8192
#: Pairs of a victim and a tuple that a group may hold before its victims are told apart by a further column.
GROUP_PAIRS = 5_000_000
#: Pattern pairs that go to the executors as a broadcast table.
PATTERN_PAIRS = 200_000
#: A value is hot if more tuples than HOT_ROWS, and more than one in HOT_SHARE, hold it.
HOT_ROWS, HOT_SHARE = 20_000, 200
#: Rows of a group up to which it is compared as an array.
ARRAY_ROWS = 256


class TooLarge(ValueError):
    """A method that compares all pairs was asked for too many rows."""


class NoFavorableOrdering(ValueError):
    """The patterns of the relation are no chain, so one sort can't bring subsumers next to victims."""


def _capped(t: DataFrame, cap: int) -> None:
    if t.limit(cap + 1).count() > cap:
        raise TooLarge(f"more than {cap} rows would be compared pair by pair")


def _same(within: Sequence[str], small: str = "t", big: str = "u") -> list[Column]:
    return [of(small, c).eqNullSafe(of(big, c)) for c in within]


def _and(parts: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a & b, parts)


def _subsumed(cols: Sequence[str], words: Sequence[str], small: str = "t", big: str = "u") -> Column:
    """subsumes() with the pattern words, which are there already, as a first and cheap test."""
    inside = [of(small, w).bitwiseAND(of(big, w)) == of(small, w) for w in words]
    return _and([*inside, of(big, NULLS) < of(small, NULLS), covers(cols, big, small)])


# ---- baselines


def _naive(t: DataFrame, cols: list[str], within: list[str], cap: int) -> DataFrame:
    """Every tuple against every other, all comparisons made: n(n-1)."""
    _capped(t, cap)
    keys = [*within, *cols]
    t = t.withColumn("__row", F.row_number().over(Window.partitionBy(*keys).orderBy(F.lit(1))))
    small, big = t.alias("t"), t.alias("u")
    hit = (_and([*_same(within), subsumes(cols)]) if within else subsumes(cols)).alias("__hit")
    pairs = small.join(big, F.lit(True), "left").select(F.struct(*(of("t", c) for c in [*t.columns])).alias("t"), hit)
    return pairs.groupBy("t").agg(F.bool_or("__hit").alias("__hit")).where("not coalesce(__hit, false)").select("t.*").drop("__row")


def _dealt(victims: DataFrame, subsumers: DataFrame, group: list[str], sizes: DataFrame, most: int) -> tuple[DataFrame, DataFrame]:
    """Both with __b: the victims of a group listed in ``sizes`` in blocks of about BLOCK_ROWS,
    each of which meets the whole group; tuples without NULL, no one's victims, have none."""
    above = subsumers.where(F.col(NULLS) < most)
    if sizes.isEmpty():
        return victims.withColumn("__b", F.when(F.col(NULLS) > 0, F.lit(0))), above.withColumn("__b", F.lit(0))

    def sized(df: DataFrame) -> DataFrame:
        return df.alias("x").join(F.broadcast(sizes.alias("s")), _and(_same(group, "x", "s")), "left").select("x.*", F.coalesce("s.__blocks", F.lit(1)).alias("__blocks"))  # one row for each BLOCK_ROWS victims at most

    block = F.pmod(F.xxhash64(*(of(None, c) for c in victims.columns if c not in (CARRY, NULLS))), F.col("__blocks")).cast("int")
    small = sized(victims).withColumn("__b", F.when(F.col(NULLS) > 0, block)).drop("__blocks")
    return small, sized(above).withColumn("__b", F.explode(F.sequence(F.lit(0), F.col("__blocks") - 1))).drop("__blocks")


def _crowds(victims: DataFrame, subsumers: DataFrame, group: list[str], most: int) -> DataFrame:
    """Groups with more than BLOCK_ROWS victims, or more than GROUP_PAIRS pairs, and the blocks their victims are dealt into."""
    low = victims.where(F.col(NULLS) > 0).select(*group, F.lit(1).alias("v"), F.lit(0).alias("u"))
    high = subsumers.where(F.col(NULLS) < most).select(*group, F.lit(0).alias("v"), F.lit(1).alias("u"))
    held = low.unionByName(high).groupBy(*group).agg(F.sum("v").alias("v"), F.sum("u").alias("u"))
    return held.where((F.col("v") > BLOCK_ROWS) | (F.col("v") * F.col("u") > GROUP_PAIRS)).select(*group, F.ceil(F.col("v") / BLOCK_ROWS).cast("int").alias("__blocks"))


def _compared(victims: DataFrame, subsumers: DataFrame, cols: list[str], within: list[str], cap: int | None = None, sql: bool = False) -> DataFrame:
    """Victims that no subsumer covers, pair by pair. Pairs are made where all columns
    agree that no victim lacks, as they must. Where that leaves more than BLOCK_ROWS victims or
    GROUP_PAIRS pairs in a group (without such a column, PAIRWISE_ROWS in all), those with a value
    in the most distinct further column are compared apart from those without one."""
    words = words_of(victims)
    facts = [F.count("*").alias("n"), F.max(NULLS).alias("most")]
    facts += [x for i, c in enumerate(cols) for x in (F.count(of(None, c)).alias(f"n{i}"), F.approx_count_distinct(of(None, c)).alias(f"d{i}"))]
    row = victims.agg(*facts).first()
    if not row["n"]:
        return victims
    keys = [c for i, c in enumerate(cols) if row[f"n{i}"] == row["n"]]
    more = [(row[f"d{i}"], c) for i, c in enumerate(cols) if 0 < row[f"n{i}"] < row["n"]]
    group = [*within, *keys]
    if group:
        crowds = materialize(_crowds(victims, subsumers, group, row["most"]))
        sizes = crowds.where("__blocks > 1")
    if more and (not crowds.isEmpty() if group else cap is None and row["n"] > PAIRWISE_ROWS):
        best = max(more)[1]
        parts = (victims.where(of(None, best).isNotNull()), victims.where(of(None, best).isNull()))
        return reduce(DataFrame.unionByName, (_compared(p, subsumers, cols, within, cap, sql) for p in parts))
    if group:
        small, big = _dealt(victims, subsumers, group, sizes, row["most"])
        if sql:
            return victims.sparkSession.sql(not_exists_sql("{t}", cols, within, "{u}", [*keys, "__b"]), t=small, u=big).drop("__b")
        rest = [c for c in cols if c not in keys]
        on = _and([*_same(within), *(of("t", c) == of("u", c) for c in [*keys, "__b"]), _subsumed(rest, words)])
        return small.alias("t").join(big.alias("u"), on, "left_anti").drop("__b")
    if row["most"] == len(cols) and not more:
        return _drop_empty(victims, subsumers, cols, within)
    if sql:
        return victims.sparkSession.sql(not_exists_sql("{t}", cols, other="{u}"), t=victims, u=subsumers)
    if victims is subsumers:
        return victims.alias("t").join(subsumers.alias("u"), _subsumed(cols, words), "left_anti")
    hit = F.broadcast(victims.alias("t")).join(subsumers.alias("u"), _subsumed(cols, words)).select(*(of("t", c) for c in cols)).distinct()  # victims: at most PAIRWISE_ROWS, or cap
    return victims.alias("t").join(hit.alias("u"), _and([of("t", c).eqNullSafe(of("u", c)) for c in cols]), "left_anti")


def _simple(t: DataFrame, cols: list[str], within: list[str], cap: int | None) -> DataFrame:
    """Pair by pair, each tuple until its first subsumer; at most n(n-1), fewer by the columns without NULL."""
    if cap is not None:
        _capped(t, cap)
    return _compared(t, t, cols, within, cap)


def maximal_of(frame: pd.DataFrame, cols: Sequence[str]) -> pd.DataFrame:
    """Tuples of a frame that no other of it subsumes, kept as growing maximal set."""
    order = frame[list(cols)].isna().sum(axis=1).sort_values(kind="stable").index
    kept: list[tuple[dict, object]] = []
    for i in order:
        own = {c: v for c, v in frame.loc[i, list(cols)].items() if not _missing(v)}
        if not any(len(own) < len(k) and all(c in k and k[c] == v for c, v in own.items()) for k, _ in kept):
            kept.append((own, i))
    return frame.loc[[i for _, i in kept]]


def _missing(v: object) -> bool:
    return v is None or v is pd.NaT or v is pd.NA or (isinstance(v, float) and v != v)


def _simple_grouped(t: DataFrame, cols: list[str], within: list[str], cap: int | None) -> DataFrame:
    """Each batch keeps its maximal tuples as they come, then all survivors are compared.

    Floating columns stay out of the local step, where NaN and NULL can't be told apart."""
    if cap is not None:
        _capped(t, cap)
    keys = [c for c in cols if t.schema[c].dataType.typeName() not in ("float", "double")]
    if not keys or len(keys) < len(cols):
        return _simple(t, cols, within, cap)

    def local(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for at in range(0, len(frame), 500):
                part = frame.iloc[at : at + 500]
                groups = [g for _, g in part.groupby(within, dropna=False)] if within else [part]
                for group in groups:
                    yield maximal_of(group, cols)

    plain = [f"__c{i}" for i in range(len(cols))]
    coded = t.select("*", *(of(None, c).cast("string").alias(p) for c, p in zip(cols, plain, strict=True)), F.monotonically_increasing_id().alias("__id"))
    ship(t.sparkSession)
    coded = materialize(coded)  # ids must not change between the two uses
    tags = coded.select("__id", *within, *plain)

    def tagged(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        renamed = (f.rename(columns=dict(zip(plain, cols, strict=True))) for f in frames)
        for out in local(renamed):
            yield out[["__id"]]

    left = coded.join(tags.mapInPandas(tagged, "__id long"), "__id", "left_semi").drop("__id", *plain)
    return _simple(left, cols, within, cap)


def not_exists_sql(view: str, cols: Sequence[str], within: Sequence[str] = (), other: str | None = None, keys: Sequence[str] = ()) -> str:
    """The general SQL form over a view of distinct tuples; ``other`` holds the subsumers, if
    they are another view, and ``keys`` are columns that equal ones must agree on."""

    def q(c: str) -> str:
        return f"`{c}`"

    held = [f"t.{q(c)} = u.{q(c)}" for c in keys] + [f"(t.{q(c)} IS NULL OR t.{q(c)} = u.{q(c)})" for c in cols if c not in keys]
    nulls = [" + ".join(f"CASE WHEN {a}.{q(c)} IS NULL THEN 1 ELSE 0 END" for c in cols) for a in "ut"]
    same = [f"t.{q(c)} <=> u.{q(c)}" for c in within]
    return f"SELECT t.* FROM {view} t WHERE NOT EXISTS (SELECT 1 FROM {other or view} u WHERE {' AND '.join([*same, *held, f'{nulls[0]} < {nulls[1]}'])})"


def _sql_not_exists(t: DataFrame, cols: list[str], within: list[str], cap: int | None) -> DataFrame:
    """The general SQL form, with the keys that _compared finds; without any Spark plans a nested loop."""
    if cap is not None:
        _capped(t, cap)
    return _compared(t, t, cols, within, cap, sql=True)


def pattern_counts(t: DataFrame) -> DataFrame:
    return t.groupBy(*words_of(t)).agg(F.count("*").alias("n"))


def favorable_ordering(t: DataFrame, cols: Sequence[str]) -> list[str]:
    """Columns from most to least often present, if the patterns are a chain under inclusion."""
    found = [r[f"{MASK}0"] for r in pattern_counts(t).limit(len(cols) + 2).collect()] if len(words_of(t)) == 1 else []
    chain = sorted(found, key=lambda x: bin(x).count("1"), reverse=True)
    if not found or len(found) > len(cols) + 1 or any(a & b != b for a, b in zip(chain, chain[1:], strict=False)):
        raise NoFavorableOrdering("the NULL patterns are no chain")
    return sorted(cols, key=lambda c: -sum(x >> cols.index(c) & 1 for x in found))


def _ordered(t: DataFrame, cols: list[str], within: list[str], order: Sequence[str] | None) -> DataFrame:
    """One sort: with patterns in a chain a victim follows a subsumer. Columns that are
    never NULL part the sort; without any, tuples part by their first column and the
    all-NULL tuple is judged apart."""
    chosen = list(order) if order else favorable_ordering(t, cols)
    words = words_of(t)
    every = [r for r in [t.agg(*(F.count_if(of(None, c).isNull()).alias(c) for c in cols)).first()]][0]
    never = [c for c in chosen if not every[c]]
    parts = never or chosen[:1]
    rest = [c for c in chosen if c not in parts]
    window = Window.partitionBy(*within, *parts).orderBy(*(of(None, c).asc_nulls_last() for c in rest)) if rest else Window.partitionBy(*within, *parts).orderBy(NULLS)
    before = F.lag(F.struct(*cols, *words, NULLS)).over(window).alias("u")
    out = t.withColumn("u", before)
    held = _and([*(F.col(f"u.`{w}`").isNotNull() & (F.col(f"u.`{w}`").bitwiseAND(F.col(w)) == F.col(w)) for w in words), F.col(f"u.`{NULLS}`") < F.col(NULLS), *(of(None, c).isNull() | (of(None, c) == F.col(f"u.`{c}`")) for c in cols)])
    kept = out.where(~F.coalesce(held, F.lit(False))).drop("u")
    return kept if never else _drop_empty(kept, t, cols, within)


def _drop_empty(kept: DataFrame, t: DataFrame, cols: list[str], within: list[str]) -> DataFrame:
    """Drop all-NULL tuples where any tuple (with the same ``within``) has a value."""
    full = t.where(F.col(NULLS) < len(cols)).select(*within).distinct() if within else t.where(F.col(NULLS) < len(cols)).select(F.lit(1).alias("__any")).limit(1)
    empty, rest = kept.where(F.col(NULLS) == len(cols)), kept.where(F.col(NULLS) < len(cols))
    on = _and(_same(within)) if within else F.lit(True)
    return rest.unionByName(empty.alias("t").join(full.alias("u"), on, "left_anti"))


# ---- pattern method


def _pattern_pairs(victims: DataFrame, subsumers: DataFrame) -> DataFrame:
    """(src, dst): patterns of subsumers and victims where src has all of dst and more."""
    src = subsumers.select(F.col(f"{MASK}0").alias("src")).distinct()
    dst = victims.select(F.col(f"{MASK}0").alias("dst")).distinct()
    high = [r[0] for r in src.limit(PATTERN_PAIRS + 1).collect()]
    low = [r[0] for r in dst.limit(PATTERN_PAIRS + 1).collect()]
    if len(high) * len(low) > 25_000_000:
        raise TooLarge(f"{len(high)} patterns: partition on a column or use the pivot method")
    pairs = [(s, d) for d in low for s in high if s & d == d and s != d]
    if len(pairs) > PATTERN_PAIRS:
        raise TooLarge(f"{len(pairs)} pattern pairs: partition on a column or use the pivot method")
    return victims.sparkSession.createDataFrame(pairs, "src bigint, dst bigint")


def emissions(subsumers: DataFrame, pairs: DataFrame, cols: Sequence[str], within: Sequence[str]) -> DataFrame:
    """Each tuple cut down to every lower pattern that victims have; equal ones once."""
    low = subsumers.alias("u").join(F.broadcast(pairs), F.col(f"u.{MASK}0") == F.col("src"))
    cut = [F.when(F.col("dst").bitwiseAND(F.lit(1 << i)) != 0, of("u", c)).alias(c) for i, c in enumerate(cols)]
    return low.select(*(of("u", c) for c in within), F.col("dst").alias(f"{MASK}0"), *cut).distinct()


def _null_pattern_anti(victims: DataFrame, subsumers: DataFrame, cols: list[str], within: list[str], merge: bool = False) -> DataFrame:
    """Victims without those that equal a subsumer cut down to their pattern."""
    if len(cols) > WORD:
        raise TooLarge(f"the pattern method takes up to {WORD} columns: partition on a column or use the pivot method")
    pairs = _pattern_pairs(victims, subsumers)
    low = pairs.select(F.col("dst").alias(f"{MASK}0")).distinct()
    cut = emissions(subsumers, pairs, cols, within)
    on = _and([*_same(within), of("t", f"{MASK}0") == of("u", f"{MASK}0"), *(of("t", c).eqNullSafe(of("u", c)) for c in cols)])
    below = victims.join(F.broadcast(low), f"{MASK}0", "left_semi")
    above = victims.join(F.broadcast(low), f"{MASK}0", "left_anti")
    big = cut.hint("merge") if merge else cut
    return below.alias("t").join(big.alias("u"), on, "left_anti").unionByName(above)


def _levels(t: DataFrame, cols: list[str], within: list[str]) -> DataFrame:
    """Level by level in rising number of NULLs; removed tuples emit nothing later."""
    t = materialize(t)
    levels = sorted(r[0] for r in t.select(NULLS).distinct().collect())
    kept = t.where(F.col(NULLS) == (levels[0] if levels else 0))
    for level in levels[1:]:
        kept = materialize(kept.unionByName(_null_pattern_anti(t.where(F.col(NULLS) == level), kept, cols, within)))
    return kept


# ---- pivot method


def _selectivity(t: DataFrame, cols: Sequence[str]) -> list[str]:
    row = t.agg(*(F.approx_count_distinct(of(None, c)).alias(f"d{i}") for i, c in enumerate(cols))).first()
    return [c for _, c in sorted(((-(row[f"d{i}"] or 0), c) for i, c in enumerate(cols)), key=lambda x: x[0])]


def _hot_values(t: DataFrame, cols: Sequence[str]) -> dict[str, list[int]]:
    """By column, hashes of the values that more than HOT_ROWS tuples and a HOT_SHARE-th of all
    tuples hold: at most HOT_SHARE a column, however large t is."""
    n = t.count()
    if n <= HOT_ROWS:
        return {}
    held = t.select(F.explode(_held(cols)).alias("p")).groupBy("p").count().where(F.col("count") > max(HOT_ROWS, n // HOT_SHARE))
    found: dict[str, list[int]] = {}
    for r in held.select("p.i", "p.h").collect():
        found.setdefault(cols[r["i"]], []).append(r["h"])
    return found


def _value(i: int, c: str) -> Column:
    return F.struct(F.lit(i).alias("i"), F.xxhash64(of(None, c)).alias("h"))


def _held(cols: Sequence[str], hot: dict[str, list[int]] | None = None) -> Column:
    """A tuple's values, as (place of the column, hash), without the hot ones."""
    return F.filter(F.array(*(F.when(_cold(c, hot or {}), _value(i, c)) for i, c in enumerate(cols))), lambda x: x.isNotNull())


def _cold(c: str, hot: dict[str, list[int]]) -> Column:
    there = of(None, c).isNotNull()
    return there & ~F.xxhash64(of(None, c)).isin(hot[c]) if c in hot else there


def _pivot_anti(victims: DataFrame, subsumers: DataFrame, cols: list[str], within: list[str]) -> DataFrame:
    """A victim looks up its most selective value; a subsumer stands under each of its own.

    No one stands under hot values. Victims that have no other value are of few kinds:
    they are looked up whole, among the subsumers cut down to their patterns; only where
    patterns are too many for that they look up a hot value."""
    order = _selectivity(subsumers, cols)
    hot = {} if within else _hot_values(subsumers, order)
    some = victims.where(F.col(NULLS) < len(cols)).withColumn("__p", F.coalesce(*(F.when(_cold(c, hot), _value(i, c)) for i, c in enumerate(order))))
    kept = _probed(some.where(F.col("__p").isNotNull()) if hot else some, subsumers, cols, within, _held(order, hot))
    if hot:
        common = some.where(F.col("__p").isNull()).drop("__p")
        try:
            whole = _null_pattern_anti(common, subsumers, cols, within)
        except TooLarge:
            first = F.coalesce(*(F.when(of(None, c).isNotNull(), _value(i, c)) for i, c in enumerate(order)))
            whole = _probed(common.withColumn("__p", first), subsumers, cols, within, _held(order))
        kept = kept.unionByName(whole)
    empty = victims.where(F.col(NULLS) == len(cols))
    return kept.unionByName(_drop_empty(empty, subsumers, cols, within))


def _probed(some: DataFrame, subsumers: DataFrame, cols: list[str], within: list[str], held: Column) -> DataFrame:
    """Tuples with a value __p to look up, without those that a subsumer standing under it covers."""
    words = words_of(some)
    under = subsumers.where(F.col(NULLS) < len(cols) - 1).select(*within, *cols, *words, NULLS, F.explode(held).alias("__p"))
    on = _and([*_same(within), of("t", "__p")["i"] == of("u", "__p")["i"], of("t", "__p")["h"] == of("u", "__p")["h"], _subsumed(cols, words)])
    return some.alias("t").join(under.alias("u"), on, "left_anti").drop("__p")


# ---- partitioning


def _array_groups(t: DataFrame, cols: list[str], keys: list[str]) -> DataFrame:
    """Groups of up to ARRAY_ROWS tuples as arrays, larger ones by join; both stop at the first subsumer."""
    words = words_of(t)
    sized = t.withColumn("__n", F.count("*").over(Window.partitionBy(*keys)))
    row = F.struct(*(of(None, c) for c in t.columns))

    def under(x: Column, y: Column) -> Column:
        return _and([*((x[w].bitwiseAND(y[w]) == x[w]) for w in words), y[NULLS] < x[NULLS], *(x[c].isNull() | F.coalesce(x[c] == y[c], F.lit(False)) for c in cols)])

    small = sized.where(F.col("__n") <= ARRAY_ROWS).groupBy(*keys).agg(F.collect_list(row).alias("__g"))
    left = small.select(F.explode(F.filter("__g", lambda x: ~F.exists("__g", lambda y: under(x, y)))).alias("__x")).select("__x.*")
    large = sized.where(F.col("__n") > ARRAY_ROWS).drop("__n")
    return left.unionByName(large.alias("t").join(large.alias("u"), _and([*_same(keys), _subsumed(cols, words)]), "left_anti"))


def _uncovered(victims: DataFrame, subsumers: DataFrame, cols: list[str], within: list[str], cap: int | None) -> DataFrame:
    """Victims of a NULL partition that no subsumer covers, compared pair by pair."""
    if cap is not None and not within and (n := victims.count()) > cap:
        raise TooLarge(f"{n} tuples have NULL in the partitioning columns, more than {cap}: take null_leg='pivot'")
    return _compared(victims, subsumers, cols, within, cap)


def _partition(t: DataFrame, cols: list[str], within: list[str], by: Sequence[str], inner: str, null_leg: str = "pivot", cap: int | None = None) -> DataFrame:
    """Tuples meet only within equal values of the partitioning columns; those with NULL
    there meet every partition that agrees on what they have. ``inner``: simple (join),
    array, or null_pattern for the comparison inside. ``null_leg``: the NULL partition
    looks up another column (pivot), or what is left of it after a removal inside meets
    what is left of the others, pair by pair (survivors; its victims are capped)."""
    if null_leg not in ("pivot", "survivors"):
        raise ValueError(f"null_leg is pivot or survivors, not {null_leg}")
    by = list(by)
    unknown = [c for c in by if c not in cols]
    if unknown or not by:
        raise ValueError(f"partition columns must be fusion columns: {unknown or by}")
    present = _and([of(None, c).isNotNull() for c in by])
    full, rest = t.where(present), t.where(~present)
    inside = [*within, *by]
    if inner == "null_pattern":
        other = [c for c in cols if c not in by]
        keyed = prepared_again(full, other)
        done = restored(_null_pattern_anti(keyed, keyed, other, inside), t) if other else full
        if null_leg == "survivors":
            done, left = materialize(done), materialize(_null_pattern_anti(rest, rest, cols, within))
            return done.unionByName(_uncovered(left, done, cols, within, cap))
        return done.unionByName(_null_pattern_anti(rest, t, cols, within))
    if inner == "array":
        done = _array_groups(full, cols, inside)
    elif inner == "simple":
        done = _compared(full, full, cols, within)
    else:
        raise ValueError(f"inner is simple, array or null_pattern, not {inner}")
    some = _any_present(by)
    partly, null = rest.where(some), rest.where(~some)
    if null_leg == "survivors":
        done = materialize(done)
        if len(by) > 1:
            done = materialize(done.unionByName(_lattice_anti(partly, t, cols, within, by)))
        left = materialize(_uncovered(null, null, cols, within, cap))
        return done.unionByName(_uncovered(left, done, cols, within, cap))
    survivors = [done]
    if len(by) > 1:
        survivors.append(_lattice_anti(partly, t, cols, within, by))
    # the complete NULL partition has no key: each of its tuples looks up another column
    if not null.isEmpty():
        survivors.append(_pivot_anti(null, t, cols, within))
    return reduce(DataFrame.unionByName, survivors)


def _any_present(by: Sequence[str]) -> Column:
    return reduce(lambda a, b: a | b, (of(None, c).isNotNull() for c in by))


def _lattice_anti(victims: DataFrame, t: DataFrame, cols: list[str], within: list[str], by: list[str]) -> DataFrame:
    """Victims of partial NULL partitions against the partitions that agree on their values:
    every tuple stands under each cut of its own partition key."""
    words = words_of(t)
    bit = reduce(lambda a, b: a.bitwiseOR(b), (F.when(of(None, c).isNotNull(), F.lit(1 << i)).otherwise(F.lit(0)) for i, c in enumerate(by)))
    cuts = F.filter(F.sequence(F.lit(1), F.lit((1 << len(by)) - 2)), lambda d: d.bitwiseAND(bit) == d)
    under = t.select(*within, *cols, *words, NULLS, F.explode(cuts).alias("__k"))
    under = under.withColumns({f"__k{i}": F.when(F.col("__k").bitwiseAND(F.lit(1 << i)) != 0, of(None, c)) for i, c in enumerate(by)})
    small = victims.withColumn("__k", bit)
    on = _and([*_same(within), of("t", "__k") == of("u", "__k"), *(of("t", c).eqNullSafe(of("u", f"__k{i}")) for i, c in enumerate(by)), _subsumed(cols, words)])
    return small.alias("t").join(under.alias("u"), on, "left_anti").drop("__k")


def prepared_again(t: DataFrame, cols: Sequence[str]) -> DataFrame:
    """t with patterns over fewer columns; the old ones are put by."""
    from nullfuse.functions.tuples import null_mask

    return t.withColumnRenamed(f"{MASK}0", "__old0").withColumn(f"{MASK}0", null_mask(cols))


def restored(t: DataFrame, like: DataFrame) -> DataFrame:
    return t.drop(f"{MASK}0").withColumnRenamed("__old0", f"{MASK}0").select(like.columns)


METHODS = ("auto", "naive", "simple", "simple_grouped", "sql_not_exists", "ordered", "partition", "null_pattern", "null_pattern_levels", "null_pattern_merge", "pivot", "key")


def remove_subsumed(
    df: DataFrame,
    cols: Sequence[str] | None = None,
    *,
    method: str = "auto",
    within: Sequence[str] = (),
    carry: Sequence[str] = (),
    dedupe: bool = True,
    partition_by: Sequence[str] | None = None,
    inner: str = "simple",
    null_leg: str = "pivot",
    order: Sequence[str] | None = None,
    lineage: str | None = None,
    cap: int | None = None,
) -> DataFrame:
    """Drop every tuple whose values another tuple holds together with more.

    ``cols`` are compared (default: all but ``within`` and ``carry``), ``within`` restricts
    comparison to equal values there (an object id, say), other columns are carried
    along. Exact duplicates become one (``dedupe=False`` keeps all copies); of their
    carried columns the least stay, or with ``lineage`` the sorted ids of all copies.

    ``cap``: methods that compare pairs refuse more rows; by default only naive
    refuses more than PAIRWISE_ROWS.

    Worst cases: naive, simple, sql_not_exists O(n^2); partition O(n^2) if
    one value holds everything, near linear on a pseudo-key; null_pattern O(min(2^m, n) n);
    pivot n*m look-up rows; ordered one sort, for chains of patterns only.
    """
    chosen = fusion_columns(df, cols, within, carry)
    within = list(within)
    names = [c for c in df.columns if not lineage or c in {*chosen, *within, lineage}]
    t = prepared(df, chosen, within, lineage, dedupe)
    by = list(partition_by or [])
    if method in ("simple", "simple_grouped", "sql_not_exists") or (method == "partition" and inner == "simple"):
        t = materialize(t)  # read several times
    if method == "auto":
        from nullfuse.plans.planner import choose_method

        t = materialize(t)  # read several times by the choice, and by the method
        plan = choose_method(t, chosen, within)
        method, by, inner = plan.method, plan.partition_by, plan.inner
    if method == "partition" and not by:
        from nullfuse.plans.costs import profile
        from nullfuse.plans.planner import choose_partition_column

        by = [choose_partition_column(profile(t, chosen))]
    run: dict[str, Callable[[], DataFrame]] = {
        "naive": lambda: _naive(t, chosen, within, PAIRWISE_ROWS if cap is None else cap),
        "simple": lambda: _simple(t, chosen, within, cap),
        "simple_grouped": lambda: _simple_grouped(t, chosen, within, cap),
        "sql_not_exists": lambda: _sql_not_exists(t, chosen, within, cap),
        "ordered": lambda: _ordered(t, chosen, within, order),
        "partition": lambda: _partition(t, chosen, within, by, inner, null_leg, cap),
        "null_pattern": lambda: _null_pattern_anti(t, t, chosen, within),
        "null_pattern_merge": lambda: _null_pattern_anti(t, t, chosen, within, merge=True),
        "null_pattern_levels": lambda: _levels(t, chosen, within),
        "pivot": lambda: _pivot_anti(t, t, chosen, within),
        "key": lambda: t,
    }
    if method not in run:
        raise ValueError(f"method is one of {METHODS}, not {method}")
    return finished(run[method](), names)


def explain_subsumed(df: DataFrame, cols: Sequence[str], id_col: str, within: Sequence[str] = ()) -> DataFrame:
    """(victim, subsumer) for every pair of ids where one tuple subsumes the other."""
    words_df = prepared(df.select(*within, *cols, F.col(f"`{id_col}`").alias("__id")), list(cols), list(within), None, False)
    t = words_df.withColumn("__id", F.col(f"{CARRY}.__id")).drop(CARRY)
    words = words_of(t)
    held = F.filter(F.array(*(F.when(of(None, c).isNotNull(), F.struct(F.lit(i).alias("i"), F.xxhash64(of(None, c)).alias("h"))) for i, c in enumerate(cols))), lambda x: x.isNotNull())
    order = _selectivity(t, cols)
    index = {c: i for i, c in enumerate(cols)}
    probe = F.coalesce(*(F.when(of(None, c).isNotNull(), F.struct(F.lit(index[c]).alias("i"), F.xxhash64(of(None, c)).alias("h"))) for c in order))
    small, big = t.withColumn("__p", probe), t.withColumn("__p", F.explode(held))
    on = _and([*_same(list(within)), of("t", "__p")["i"] == of("u", "__p")["i"], of("t", "__p")["h"] == of("u", "__p")["h"], _subsumed(cols, words)])
    pairs = small.where("__p is not null").alias("t").join(big.alias("u"), on).select(of("t", "__id").alias("victim"), of("u", "__id").alias("subsumer"))
    empty = t.where(F.col(NULLS) == len(cols)).alias("t").join(t.where(F.col(NULLS) < len(cols)).alias("u"), _and(_same(list(within))) if within else F.lit(True))
    return pairs.unionByName(empty.select(of("t", "__id").alias("victim"), of("u", "__id").alias("subsumer")))
