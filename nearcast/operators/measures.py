"""Accuracy, uncertainty and cost measures."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearcast.params import Params

#: Two-sided normal quantiles.
QUANTILES = {50: 0.6744897501960817, 90: 1.6448536269514722, 95: 1.959963984540054}


def mae(x: DataFrame, *by: str) -> DataFrame:
    return x.groupBy(*(by or ("h",))).agg(F.avg(F.abs(F.col("mu") - F.col("y"))).alias("mae"), F.count(F.lit(1)).alias("n"))


def nlpd(mu: Column, var: Column, y: Column) -> Column:
    return 0.5 * F.log(2 * F.lit(np.pi) * var) + (y - mu) * (y - mu) / (2 * var)


def mnlpd(x: DataFrame, *by: str) -> DataFrame:
    return x.groupBy(*(by or ("h",))).agg(F.avg(nlpd(F.col("mu"), F.col("var"), F.col("y"))).alias("mnlpd"), F.count(F.lit(1)).alias("n"))


def coverage(x: DataFrame, *by: str) -> DataFrame:
    inside = lambda q: F.avg((F.abs(F.col("y") - F.col("mu")) <= q * F.sqrt("var")).cast("double"))
    return x.groupBy(*(by or ("h",))).agg(*[inside(q).alias(f"coverage{level}") for level, q in QUANTILES.items()])


def scores(x: DataFrame, *by: str) -> DataFrame:
    """MAE, MNLPD and interval coverage together, one pass."""
    inside = lambda q: F.avg((F.abs(F.col("y") - F.col("mu")) <= q * F.sqrt("var")).cast("double"))
    return x.groupBy(*(by or ("h",))).agg(
        F.avg(F.abs(F.col("mu") - F.col("y"))).alias("mae"), F.avg(nlpd(F.col("mu"), F.col("var"), F.col("y"))).alias("mnlpd"), inside(QUANTILES[90]).alias("coverage90"), F.count(F.lit(1)).alias("n")
    )


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(d, recall, n): share of the true neighbours that were found, by length."""
    hit = found.select("sensor_id", "t0", "d", "t", F.lit(1).alias("hit"))
    return truth.join(hit, ["sensor_id", "t0", "d", "t"], "left").groupBy("d").agg(F.avg(F.coalesce("hit", F.lit(0)).cast("double")).alias("recall"), F.count(F.lit(1)).alias("n"))


def violations(lb: DataFrame, dist: DataFrame, column: str = "lb_max") -> DataFrame:
    """(d, n, violations, tightness): bounds above their distance must not exist."""
    both = lb.join(dist.select("sensor_id", "t0", "d", "t", "dist"), ["sensor_id", "t0", "d", "t"])
    return both.groupBy("d").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col(column) > F.col("dist")).alias("violations"), F.avg(F.when(F.col("dist") > 0, F.col(column) / F.col("dist"))).alias("tightness"))


def bytes_per_sensor(n: int, p: Params) -> int:
    """Values, both bounds of every slot and tile, and one suffix-bound list a length."""
    return 8 * n + 2 * 8 * (p.longest - p.omega + 1) * (n // p.omega) + 8 * n * len(p.lengths)


def capacity(df: DataFrame, p: Params, memory: int, fraction: float = 1.0) -> DataFrame:
    """(sensors, points, bytes_per_sensor, capacity): sensors of this mean length that a memory holds."""
    per = df.groupBy("sensor_id").agg(F.count(F.lit(1)).alias("n"))
    n = F.floor(F.avg("n") * fraction)
    size = 8 * n + F.lit(16 * (p.longest - p.omega + 1)) * F.floor(n / p.omega) + 8 * n * len(p.lengths)
    return per.agg(F.count(F.lit(1)).alias("sensors"), F.sum("n").alias("points"), size.cast("long").alias("bytes_per_sensor"), F.floor(F.lit(memory) / size).cast("long").alias("capacity"))
