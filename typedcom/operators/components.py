"""Connected components by alternating star contractions.

Each pass hangs every vertex's larger neighbours, then its smaller ones, below its smallest
neighbour.  Passes are O(log^2 V); each is two joins keyed by vertex, with partial aggregation
for the minima, so a hub's neighbour list is never gathered in one row, and skewed joins are
left for adaptive execution to split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.durable import cut, drop


def _stars(edges: DataFrame) -> DataFrame:
    """One large-star and one small-star pass over edges (u, v) with u > v."""
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
    low = large.groupBy("u").agg(F.min("v").alias("m"))
    return large.join(low, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def components(edges: DataFrame, a: str = "src", b: str = "dst", max_passes: int = 60) -> DataFrame:
    """DataFrame (id, component_id) of every vertex that has an edge; component_id is the least id reachable."""
    now = edges.select(F.greatest(a, b).cast("long").alias("u"), F.least(a, b).cast("long").alias("v")).where("u <> v").distinct()
    now, seen = cut(now, "edges"), None
    for _ in range(max_passes):
        nxt = cut(_stars(now), "edges")
        mark = nxt.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v")), F.sum(F.hash("u", "v").cast("long"))).first()
        drop(now)
        now = nxt
        if mark == seen:
            break
        seen = mark
    else:
        raise RuntimeError(f"components did not settle in {max_passes} passes")
    return now.select(F.col("u").alias("id"), F.col("v").alias("component_id")).union(now.select(F.col("v").alias("id"), F.col("v").alias("component_id")).distinct())
