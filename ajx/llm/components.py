"""Connected components of an edge table, by alternating minimum-neighbour rewiring.

Every round is a few aggregations over edges; no vertex set or group is gathered
anywhere.  A vertex of high degree is an ordinary group-by key whose minimum is
pre-aggregated, and its edges are rewired to smaller vertices in place.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ajx.llm.common import drop_stash, stash


def _rewire(edges: DataFrame, smaller_only: bool) -> DataFrame:
    """Point each neighbour of a vertex (all of them, or the smaller ones) at the vertex's minimum."""
    if smaller_only:
        seen = edges.select(F.col("hi").alias("v"), F.col("lo").alias("n"))
    else:
        seen = edges.select(F.col("hi").alias("v"), F.col("lo").alias("n")).union(edges.select("lo", "hi"))
    least = seen.groupBy("v").agg(F.least(F.min("n"), F.col("v")).alias("m"))
    if smaller_only:
        moved = seen.join(least, "v").select(F.col("n").alias("hi"), F.col("m").alias("lo"))
        moved = moved.union(least.select(F.col("v").alias("hi"), F.col("m").alias("lo")))
    else:
        moved = seen.filter("n > v").join(least, "v").select(F.col("n").alias("hi"), F.col("m").alias("lo"))
    return moved.filter("hi > lo").distinct()


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(vertex, component): component is the smallest vertex reachable.  Loops and repeats are harmless;
    vertices must not be null; an empty edge table gives an empty result."""
    e = edges.select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")).filter("hi > lo").distinct()
    e = stash(e)
    before = None
    for _ in range(max_rounds):
        last, e = e, stash(_rewire(_rewire(e, smaller_only=False), smaller_only=True))
        drop_stash(last)
        now = e.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = e.select(F.col("lo").alias("vertex")).distinct().withColumn("component", F.col("vertex"))
    return e.select(F.col("hi").alias("vertex"), F.col("lo").alias("component")).union(roots)
