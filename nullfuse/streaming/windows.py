"""Fusion over streams: within windows, incrementally into a table, and as keyed state.

The removal is not monotone (a later tuple can remove an earlier one), so rows
leave when the watermark closes their window or timer: no retractions.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.listener import StreamingQueryListener
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from nullfuse.operators.complement import merge_tuples
from nullfuse.operators.union import remove_subsumed_across
from nullfuse.operators.subsumption import remove_subsumed
from nullfuse.shipping import ship


def _subsumed(x: Column, y: Column, cols: Sequence[str]) -> Column:
    held = [x[c].isNull() | F.coalesce(x[c] == y[c], F.lit(False)) for c in cols]
    more = [x[c].isNull() & y[c].isNotNull() for c in cols]
    return reduce(lambda a, b: a & b, held) & reduce(lambda a, b: a | b, more)


def _grouped(stream: DataFrame, time: str, keys: Sequence[str], cols: Sequence[str], window: str, slide: str | None, late: str, session: bool) -> DataFrame:
    """w, keys, g: the distinct tuples of each key and window as an array of structs."""
    span = F.session_window(time, window) if session else F.window(time, window, slide) if slide else F.window(time, window)
    if stream.isStreaming:
        stream = stream.withWatermark(time, late)
    return stream.groupBy(span.alias("w"), *keys).agg(F.collect_set(F.struct(*cols)).alias("g"))


def windowed_subsumption(stream: DataFrame, time: str, keys: Sequence[str], cols: Sequence[str], window: str = "1 hour", slide: str | None = None, late: str = "10 minutes", session: bool = False) -> DataFrame:
    """window_start, window_end, keys, cols: what the removal leaves of each key and window.

    Works on streams (append mode) and batches alike. A group is one key's distinct
    tuples in one window; choose keys and windows so that this stays small. Rows
    behind the watermark are dropped and counted by Spark.
    """
    groups = _grouped(stream, time, keys, cols, window, slide, late, session)
    left = F.filter("g", lambda x: ~F.exists("g", lambda y: _subsumed(x, y, cols)))
    flat = groups.select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *keys, F.explode(left).alias("t"))
    return flat.select("window_start", "window_end", *keys, "t.*")


def windowed_complementation(stream: DataFrame, time: str, keys: Sequence[str], cols: Sequence[str], window: str = "1 hour", slide: str | None = None, late: str = "10 minutes", session: bool = False, max_sets: int = 200_000) -> DataFrame:
    """window_start, window_end, keys, cols: each key and window's tuples with complements merged.

    Streams (append mode) and batches alike; choose keys and windows so that a group
    stays small. Merging is not monotone either, so groups leave when their window
    closes. More than ``max_sets`` sets in a group raise.
    """
    ship(stream.sparkSession)
    groups = _grouped(stream, time, keys, cols, window, slide, late, session)
    heads, names = ["window_start", "window_end", *keys], list(cols)
    flat = groups.select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *keys, "g")
    schema = flat.select(*heads, F.explode("g").alias("t")).select(*heads, "t.*").schema

    def merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at: list[int] = []
            out: list[tuple] = []
            for i, group in enumerate(batch.column("g").to_pylist()):
                for row in merge_tuples([tuple(t[c] for c in names) for t in group], max_sets):
                    at.append(i)
                    out.append(row)
            kind = batch.schema.field("g").type.value_type
            own = [pa.array([row[j] for row in out], kind.field(c).type) for j, c in enumerate(names)]
            place = pa.array(at, pa.int64())
            yield pa.RecordBatch.from_arrays([*(batch.column(h).take(place) for h in heads), *own], [*heads, *names])

    return flat.mapInArrow(merged, schema)


class LateRows(StreamingQueryListener):
    """Rows that came behind the watermark, by query name: ``spark.streams.addListener(LateRows())``.

    Spark counts them where state is kept: before a windowed aggregate equal rows of
    a task may have become one already.
    """

    def __init__(self) -> None:
        self.dropped: dict[str, int] = {}

    def onQueryStarted(self, event) -> None:  # noqa: N802  names are Spark's
        pass

    def onQueryProgress(self, event) -> None:  # noqa: N802
        name = event.progress.name or str(event.progress.id)
        self.dropped[name] = self.dropped.get(name, 0) + sum(s.numRowsDroppedByWatermark for s in event.progress.stateOperators)

    def onQueryIdle(self, event) -> None:  # noqa: N802
        pass

    def onQueryTerminated(self, event) -> None:  # noqa: N802
        pass


def keyed_maximal_set(stream: DataFrame, time: str, key: str, cols: Sequence[str], idle: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """key and cols (as strings): each key's surviving tuples, emitted when no row came for ``idle``.

    State per key is its current maximal set: arrivals that are subsumed never enter,
    members that an arrival subsumes leave. Columns are compared as strings.
    """
    ship(stream.sparkSession)
    names = list(cols)
    text = stream.withWatermark(time, late).select(F.col(time), F.col(key).cast("string").alias(key), *(F.col(c).cast("string").alias(c) for c in names))
    wait = int(pd.Timedelta(idle).total_seconds() * 1000)

    def step(group: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            (held,) = state.get
            state.remove()
            yield pd.DataFrame([(group[0], *row) for row in held], columns=[key, *names])
            return
        held = [tuple(r) for r in state.get[0]] if state.exists else []
        latest = 0
        for frame in frames:
            latest = max(latest, int(frame[time].max().timestamp() * 1000))
            for row in frame[names].itertuples(index=False, name=None):
                row = tuple(None if v is None or v != v else v for v in row)
                if row in held or any(below(row, u) for u in held):
                    continue
                held = [u for u in held if not below(u, row)] + [row]
        state.update(([list(r) for r in held],))
        state.setTimeoutTimestamp(max(latest, state.getCurrentWatermarkMs()) + wait)

    out = f"`{key}` string, " + ", ".join(f"`{c}` string" for c in names)
    return text.groupBy(key).applyInPandasWithState(step, out, "held array<array<string>>", "append", GroupStateTimeout.EventTimeTimeout)


def below(t: Sequence, u: Sequence) -> bool:
    """u holds every value of t and more."""
    return all(x is None or x == y for x, y in zip(t, u, strict=True)) and any(x is None and y is not None for x, y in zip(t, u, strict=True))


class IncrementalUnion:
    """foreachBatch sink that keeps a table free of subsumed tuples.

    Each batch is reduced by itself, then against the table. Versions are folders
    named by batch id, so a batch that is run again gives the same version.
    """

    def __init__(self, path: str, cols: Sequence[str]):
        self.path, self.cols = path.rstrip("/"), list(cols)

    def _at(self, version: int) -> str:
        return f"{self.path}/version={version}"

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        new = remove_subsumed(batch.select(*self.cols), method="pivot")
        if batch_id > 0:
            new = remove_subsumed_across(spark.read.parquet(self._at(batch_id - 1)), new, self.cols)
        new.select(*self.cols).write.mode("overwrite").parquet(self._at(batch_id))

    def read(self, spark, version: int) -> DataFrame:
        return spark.read.parquet(self._at(version))
