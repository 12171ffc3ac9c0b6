"""Connected components of a slim edge table by alternating star contraction.

Each round links every vertex's larger neighbours, then its smaller ones, to the smallest of
them; the edges shrink to one star a component. Labels are pre-aggregated before they shuffle
and hot vertices are joined by broadcast (see ``common.attach``). Nothing reaches the driver
but counts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearcast.llm.common import attach, written


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(vertex, root) of every vertex of ``edges`` (a, b longs); the root is the component's smallest."""
    e = written(edges.where("a != b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    seen = None
    for _ in range(rounds):
        n = e.count()
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = written(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"), F.count(F.lit(1)).alias("group_size")))
        large = attach(both, least, "u", 2 * n).where("v > u and v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = written(large)
        least = written(large.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("group_size")))
        small = attach(large, least, "u", n).where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = written(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct())
        now = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError("star contraction did not converge")
    return e.select(F.col("u").alias("vertex"), F.col("v").alias("root")).unionByName(e.select(F.col("v").alias("vertex"), F.col("v").alias("root")).distinct())
