"""Connected components by alternating star contractions, without collecting edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nullfuse.storage import materialize


def connected_components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root) for each node of edges (a, b); root is the least node reachable.

    Every round hangs a node's larger neighbours, then its smaller ones, on its
    least neighbour. Least neighbours are partial aggregates, so a hub costs no
    more than its edges; the edge table is written to the shared folder each round.
    Loops and repeated edges don't matter; no edges give an empty result.
    """
    pairs = edges.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).where("hi <> lo").distinct()
    pairs, before = materialize(pairs), None
    for _ in range(rounds):
        state = pairs.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
        if state == before or not state[0]:
            return pairs.select(F.col("hi").alias("node"), F.col("lo").alias("root")).union(pairs.select(F.col("lo").alias("node"), F.col("lo").alias("root"))).distinct()
        before = state
        least = pairs.groupBy("hi").agg(F.min("lo").alias("m"))
        large = pairs.join(least.withColumnRenamed("hi", "lo"), "lo", "left").select("hi", F.coalesce("m", "lo").alias("lo")).distinct()
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(least, "hi").where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo")).union(least.select("hi", F.col("m").alias("lo")))
        pairs = materialize(small.distinct())
    raise RuntimeError(f"components did not settle in {rounds} rounds")
