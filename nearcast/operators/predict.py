"""From neighbours to forecasts: mean cells, GP cells, mixing, and replay over requests."""

from __future__ import annotations

import os

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearcast.functions import forecaster, gp
from nearcast.operators import search, series
from nearcast.params import Params

os.environ.setdefault("OMP_NUM_THREADS", "1")  # many tasks, one thread each

FORECASTS = "sensor_id string, t0 long, h int, mu double, var double, n_neighbours int"


def grid(df: DataFrame, p: Params) -> DataFrame:
    """(sensor_id, k, d, w): the cells that each sensor's history can fill, with equal weights.

    A cell needs k segments of length d whose outcome at the largest horizon is known.
    """
    all_cells = F.array(*[F.struct(F.lit(k).alias("k"), F.lit(d).alias("d")) for k in p.ks for d in p.lengths])
    n = df.groupBy("sensor_id").agg(F.count(F.lit(1)).alias("n"))
    cells = n.select("sensor_id", F.filter(all_cells, lambda c: F.col("n") - c["d"] - p.h + 1 >= c["k"]).alias("cells"))
    return cells.select("sensor_id", F.explode("cells").alias("c"), (F.lit(1.0) / F.size("cells")).alias("w")).select("sensor_id", "c.*", "w")


def mean_cell(outcomes: DataFrame, p: Params) -> DataFrame:
    """(sensor_id, t0, h, k, d, mu, var, n): average and population variance of the neighbours' outcomes."""
    per = search.prefix(outcomes, p.ks).groupBy("sensor_id", "t0", "h", "k", "d")
    return per.agg(F.avg("y").alias("mu"), F.greatest(F.var_pop("y"), F.lit(p.var_floor)).alias("var"), F.count(F.lit(1)).alias("n"))


def packed(nn: DataFrame, df: DataFrame, req: DataFrame, p: Params) -> DataFrame:
    """One row per request, length and horizon: the probe's suffix, neighbour segments and outcomes by rank."""
    seg = series.segments(df, p.lengths[0]).withColumn("d", F.lit(p.lengths[0]))
    for d in p.lengths[1:]:
        seg = seg.unionByName(series.segments(df, d).withColumn("d", F.lit(d)))
    with_y = search.outcomes(nn, df, p.horizons).join(seg, ["sensor_id", "d", "t"])
    rows = with_y.groupBy("sensor_id", "t0", "d", "h").agg(F.sort_array(F.collect_list(F.struct("rank", "y", "seg"))).alias("n"))
    probes = req.select("sensor_id", "t0", "probe")
    both = rows.join(probes, ["sensor_id", "t0"])
    return both.select("sensor_id", "t0", F.col("d").cast("int").alias("d"), F.col("h").cast("int").alias("h"), F.slice("probe", F.size("probe") - F.col("d") + 1, F.col("d")).alias("x0"), F.transform("n", lambda x: x["y"]).alias("y"), F.transform("n", lambda x: x["seg"]).alias("x"))


def packed_by_kernel(df: DataFrame, req: DataFrame, p: Params, strategy: str = "index") -> DataFrame:
    """As ``packed``, from a search that brings segments and outcomes along."""
    nn = search.neighbours_with_values(df, req, p, strategy)
    rows = nn.groupBy("sensor_id", "t0", "d").agg(F.sort_array(F.collect_list(F.struct("rank", "ys", "seg"))).alias("n"))
    at = F.explode(F.array(*[F.struct(F.lit(h).alias("h"), F.lit(i).alias("i")) for i, h in enumerate(p.horizons)])).alias("at")
    both = series.spread(rows, "sensor_id", "t0", "d").join(req.select("sensor_id", "t0", "probe"), ["sensor_id", "t0"]).select("*", at)
    return both.select("sensor_id", "t0", F.col("d").cast("int").alias("d"), F.col("at.h").cast("int").alias("h"), F.slice("probe", F.size("probe") - F.col("d") + 1, F.col("d")).alias("x0"), F.transform("n", lambda x: x["ys"][F.col("at.i")]).alias("y"), F.transform("n", lambda x: x["seg"]).alias("x"))


def gp_cell(rows: DataFrame, p: Params) -> DataFrame:
    """(sensor_id, t0, h, k, d, mu, var, n) by a freshly fitted GP for every k of each packed row."""

    def run(it):
        for batch in it:
            out = []
            s, t0, d, h, x0, y, x = (c.to_pylist() for c in batch.columns)
            for i in range(batch.num_rows):
                xs, ys, q = np.array(x[i]), np.array(y[i]), np.array(x0[i])
                for k in p.ks:
                    mu, var, _ = gp.cell(q, xs[:k], ys[:k], None, p.steps, p.first_steps, p.var_floor, p.center)
                    out.append((s[i], t0[i], h[i], k, d[i], mu, var, len(ys[:k])))
            types = (pa.string(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.int64())
            cols = list(zip(*out, strict=True)) if out else [[]] * 8
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=["sensor_id", "t0", "h", "k", "d", "mu", "var", "n"])

    return rows.mapInArrow(run, "sensor_id string, t0 long, h int, k int, d int, mu double, var double, n long")


def combine(cells: DataFrame, how: str = "mixture", weight: Column | None = None) -> DataFrame:
    """(sensor_id, t0, h, mu, var, n_neighbours) of weighted cells (default: equal weights)."""
    w = F.lit(1.0) if weight is None else weight
    per = cells.withColumn("__w", w).groupBy("sensor_id", "t0", "h").agg(
        F.sum("__w").alias("sw"), F.sum(F.col("__w") * F.col("mu")).alias("sm"), F.sum(F.col("__w") * (F.col("var") + F.col("mu") * F.col("mu"))).alias("s2"),
        F.sum(F.col("__w") * F.col("__w") * F.col("var")).alias("sl"), F.max("n").cast("int").alias("n_neighbours"),
    )
    mu = F.col("sm") / F.col("sw")
    var = F.col("s2") / F.col("sw") - mu * mu if how == "mixture" else F.col("sl") / (F.col("sw") * F.col("sw"))
    return per.select("sensor_id", "t0", "h", mu.alias("mu"), var.alias("var"), "n_neighbours")


def loglik(y: Column, mu: Column, var: Column) -> Column:
    return -0.5 * F.log(2 * F.lit(np.pi) * var) - (y - mu) * (y - mu) / (2 * var)


def forecast(df: DataFrame, req: DataFrame, p: Params, cell: str = "mean", how: str = "mixture", strategy: str = "index", engine: str = "arrow") -> DataFrame:
    """Forecasts of independent requests with equal weights: search once, serve every k, length and horizon."""
    if cell == "gp" and engine == "arrow":
        return combine(gp_cell(packed_by_kernel(df, req, p, strategy), p), how)
    nn = search.suffix_knn(df, req, p, strategy, engine)
    cells = mean_cell(search.outcomes(nn, df, p.horizons), p) if cell == "mean" else gp_cell(packed(nn, df, req, p), p)
    return combine(cells, how)


def replay(df: DataFrame, p: Params, steps: int, cell: str = "mean", variant: str = "adaptive", back: int = 0) -> DataFrame:
    """Continuous forecasts of the last ``steps`` ticks (``back`` before the end), one task a sensor.

    Variants: adaptive (weights and naps), fixed (equal weights), single (one cell).
    """

    def run(table: pa.Table) -> pa.Table:
        order = np.argsort(table["pos"].to_numpy(), kind="stable")
        c, sensor = table["value"].to_numpy()[order], table["sensor_id"][0].as_py()
        start = max(1, len(c) - steps - back)
        rows = [(sensor, t0, h, mu, var, n) for t0, h, mu, var, n in forecaster.replay(c, start, steps, p, cell, variant)]
        cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
        types = (pa.string(), pa.int64(), pa.int32(), pa.float64(), pa.float64(), pa.int32())
        return pa.table({n: pa.array(c, t) for n, c, t in zip(("sensor_id", "t0", "h", "mu", "var", "n_neighbours"), cols, types, strict=True)})

    return series.spread(df.select("sensor_id", "pos", "value"), "sensor_id").groupBy("sensor_id").applyInArrow(run, FORECASTS)


def naps(df: DataFrame, p: Params, steps: int, cell: str = "mean") -> DataFrame:
    """(sensor_id, offered, made, wake_ratio, nap, times): how much of the grid sleeping saves, and how long naps are.

    ``offered`` counts the forecasts of all cells over ``steps`` ticks, ``made`` those of awake
    ones; a row for each nap length taken, or one without.
    """

    def run(table: pa.Table) -> pa.Table:
        c, sensor = table["value"].to_numpy()[np.argsort(table["pos"].to_numpy(), kind="stable")], table["sensor_id"][0].as_py()
        f = forecaster.Forecaster(p, cell)
        start = max(1, len(c) - steps)
        f.load(c[:start])
        for v in c[start:]:
            f.tick(float(v))
        rows = [(sensor, f.offered, f.made, f.made / max(1, f.offered), nap, n) for nap, n in (sorted(f.naps.items()) or [(0, 0)])]
        types = (pa.string(), pa.int64(), pa.int64(), pa.float64(), pa.int32(), pa.int64())
        return pa.table({n: pa.array(x, t) for n, x, t in zip(("sensor_id", "offered", "made", "wake_ratio", "nap", "times"), zip(*rows, strict=True), types, strict=True)})

    kind = "sensor_id string, offered long, made long, wake_ratio double, nap int, times long"
    return series.spread(df.select("sensor_id", "pos", "value"), "sensor_id").groupBy("sensor_id").applyInArrow(run, kind)


def with_truth(forecasts: DataFrame, df: DataFrame) -> DataFrame:
    """Forecasts whose truth has arrived, with it as ``y``."""
    y = df.select("sensor_id", F.col("pos").alias("__at"), F.col("value").alias("y"))
    return forecasts.withColumn("__at", F.col("t0") + F.col("h")).join(y, ["sensor_id", "__at"]).drop("__at")
