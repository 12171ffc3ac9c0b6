"""Envelopes and lower bounds of banded warping, as Column expressions.

An envelope is the running minimum and maximum over ``rho`` positions to each side, taken over the
whole probe or the whole history: a tile's own envelope would be too narrow and no bound. The
larger of the two bounds is taken after summing, never inside the sum.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def envelope(df: DataFrame, rho: int, key: str = "sensor_id", order: str = "pos", value: str = "value") -> DataFrame:
    """``df`` plus ``lo`` and ``hi``, clipped at the ends of each series."""
    w = Window.partitionBy(key).orderBy(order).rowsBetween(-rho, rho)
    return df.withColumn("lo", F.min(value).over(w)).withColumn("hi", F.max(value).over(w))


def envelope_arrays(x: Column, rho: int | Column) -> tuple[Column, Column]:
    """(lo, hi) arrays of an array column."""
    rho = rho if isinstance(rho, Column) else F.lit(rho)

    def near(i: Column) -> Column:
        first = F.greatest(i - rho, F.lit(0))
        return F.slice(x, first + 1, F.least(i + rho, F.size(x) - 1) - first + 1)

    at = F.sequence(F.lit(0), F.size(x) - 1)
    return F.transform(at, lambda i: F.array_min(near(i))), F.transform(at, lambda i: F.array_max(near(i)))


def _sum(x: Column) -> Column:
    return F.aggregate(x, F.lit(0.0), lambda s, v: s + v)


def outside(lo: Column, hi: Column, x: Column) -> Column:
    """Sum of the squared excess of ``x`` outside [lo, hi], position by position."""
    excess = F.zip_with(F.arrays_zip(lo.alias("lo"), hi.alias("hi")), x, lambda e, v: F.greatest(v - e["hi"], e["lo"] - v, F.lit(0.0)))
    return _sum(F.transform(excess, lambda v: v * v))


def env_q(q: Column, c: Column, rho: int) -> Column:
    lo, hi = envelope_arrays(q, rho)
    return outside(lo, hi, c)


def env_c(q: Column, c: Column, rho: int) -> Column:
    lo, hi = envelope_arrays(c, rho)
    return outside(lo, hi, q)


def env_max(q: Column, c: Column, rho: int) -> Column:
    return F.greatest(env_q(q, c, rho), env_c(q, c, rho))


def sq_euclid(q: Column, c: Column) -> Column:
    return _sum(F.zip_with(q, c, lambda a, b: (a - b) * (a - b)))


def ends(q: Column, c: Column) -> Column:
    """First and last points are always matched to each other (one point: once)."""
    first, last = F.get(q, F.lit(0)) - F.get(c, F.lit(0)), F.element_at(q, -1) - F.element_at(c, -1)
    return first * first + F.when(F.size(q) > 1, last * last).otherwise(F.lit(0.0))


def outside_sql(lo: str, hi: str, x: str) -> str:
    return f"list_sum(list_transform(range(1, len({x}) + 1), lambda i: pow(greatest({x}[i] - {hi}[i], {lo}[i] - {x}[i], 0), 2)))"


def envelope_sql(x: str, rho: int, which: str) -> str:
    return f"list_transform(range(1, len({x}) + 1), lambda i: list_{which}({x}[greatest(i - {rho}, 1):least(i + {rho}, len({x}))]))"
