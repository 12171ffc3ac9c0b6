"""Dynamic time warping with un-rooted squared costs, as Column expressions.

The band limits the offset of matched positions to ``rho``; a row of the recursion holds only the
``2 rho + 1`` cells inside it. These expressions are the readable reference; ``kernels`` has the
vectorised form for large inputs.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

INF = float("inf")


def banded(q: Column, c: Column, rho: int | Column) -> Column:
    """Banded distance of two arrays of one length; null if either is null, 0 if both are empty."""
    rho = rho if isinstance(rho, Column) else F.lit(rho)
    zero = F.lit(0.0)
    # cell o of row i is position j = i + o - rho of c; the row before the first holds the start at o = rho
    start = F.transform(F.sequence(F.lit(0), 2 * rho), lambda o: F.when(o == rho, zero).otherwise(F.lit(INF)))

    def row(before: Column, i: Column) -> Column:
        def cell(done: Column, o: Column) -> Column:
            j = i + o - rho
            gap = F.get(q, i) - F.get(c, j)
            least = F.least(F.get(before, o), F.get(before, o + 1), F.get(done, o - 1), F.lit(INF))
            return F.concat(done, F.array(F.when((j >= 0) & (j < F.size(c)), gap * gap + least).otherwise(F.lit(INF))))

        return F.aggregate(F.sequence(F.lit(0), 2 * rho), F.array().cast("array<double>"), cell)

    last = F.aggregate(F.sequence(F.lit(0), F.size(q) - 1), start, row)
    return F.when(F.size(q) == 0, zero).otherwise(F.get(last, rho))


def full(q: Column, c: Column) -> Column:
    """Unconstrained distance: the band spans the whole length."""
    return banded(q, c, F.size(q))


def banded_sql(q: str, c: str, rho: int | str) -> str:
    """DuckDB text of ``banded`` over list columns."""
    return (
        f"list_reduce(range(0, len({q})), lambda b, i: list_reduce(range(0, 2 * ({rho}) + 1), lambda a, o: list_append(a, "
        f"CASE WHEN i + o - ({rho}) >= 0 AND i + o - ({rho}) < len({c}) "
        f"THEN ({q}[i + 1] - {c}[i + o - ({rho}) + 1]) * ({q}[i + 1] - {c}[i + o - ({rho}) + 1]) + least(b[o + 1], coalesce(b[o + 2], 'inf'::DOUBLE), coalesce(a[o], 'inf'::DOUBLE)) "
        f"ELSE 'inf'::DOUBLE END), []::DOUBLE[]), list_transform(range(0, 2 * ({rho}) + 1), lambda o: CASE WHEN o = ({rho}) THEN 0.0::DOUBLE ELSE 'inf'::DOUBLE END))[({rho}) + 1]"
    )
