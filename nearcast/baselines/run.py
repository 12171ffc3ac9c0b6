"""Rival forecasters over all sensors: one task a sensor, no loop on the driver."""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from nearcast.baselines.models import MODELS, ONLINE, UPDATED
from nearcast.operators import series
from nearcast.operators.series import by_pos

SCHEMA = "sensor_id string, t0 long, h int, mu double, var double, n_neighbours int, train_s double, predict_ms double"
COLUMNS = [x.split()[0] for x in SCHEMA.split(", ")]
TYPES = (pa.string(), pa.int64(), pa.int32(), pa.float64(), pa.float64(), pa.int32(), pa.float64(), pa.float64())


def _table(rows: list[tuple]) -> pa.Table:
    cols = list(zip(*rows, strict=True)) if rows else [[]] * len(TYPES)
    return pa.table({n: pa.array(c, t) for n, c, t in zip(COLUMNS, cols, TYPES, strict=True)})


def trained(c: np.ndarray, cut: int, name: str, horizons: tuple[int, ...], steps: int, d: int, options: dict) -> list[tuple]:
    """Rows (t0, h, mu, var, n, train seconds, predict ms) for ``steps`` requests from ``cut`` - 1 on.

    Offline regressors see only outcomes known before the first request; online ones, tick by tick,
    also every outcome that has arrived by then.
    """
    out = []
    t0s = np.arange(max(d, cut) - 1, min(max(d, cut) - 1 + steps, len(c)))
    if not len(t0s):
        return out
    if name in ONLINE:
        model = MODELS[name](**options)
        for t0 in t0s:
            began = time.perf_counter()
            got = model.forecast(c[: t0 + 1], horizons)
            ms = (time.perf_counter() - began) * 1000
            out += [(int(t0), h, mu, var, 0, 0.0, ms) for h, (mu, var) in zip(horizons, got, strict=True)]
        return out
    for h in horizons:
        last = cut - d - h  # windows whose outcome lies before the cut
        if last < 4:
            continue
        began = time.perf_counter()
        shift = float(c[d - 1 + h : d + h + last].mean())
        shifted = c - shift
        windows = np.lib.stride_tricks.sliding_window_view(shifted, d)  # a view: no copy of overlapping values
        model = MODELS[name](**options).fit(windows[: last + 1], shifted[d - 1 + h : d + h + last])
        spent = time.perf_counter() - began
        began = time.perf_counter()
        if name in UPDATED:
            mu, var = updating(model, windows, shifted, t0s, last, d, h)
        else:
            mu, var = model.predict(windows[t0s - d + 1])
        ms = (time.perf_counter() - began) * 1000 / len(t0s)
        out += [(int(t), h, float(m) + shift, float(v), 0, spent, ms) for t, m, v in zip(t0s, mu, var, strict=True)]
    return out


def updating(model, windows: np.ndarray, c: np.ndarray, t0s: np.ndarray, last: int, d: int, h: int) -> tuple[np.ndarray, np.ndarray]:
    """Forecasts at consecutive ticks, each after the model has learnt the outcomes known by then.

    ``last`` is the last window learnt so far; at t0 the window that starts at t0 - d - h + 1 has its outcome.
    """
    mu, var = np.zeros(len(t0s)), np.zeros(len(t0s))
    for i, t0 in enumerate(t0s.tolist()):
        new = np.arange(last + 1, t0 - d - h + 2)
        if len(new):
            model.learn(windows[new], c[new + d - 1 + h])
            last = int(new[-1])
        (mu[i],), (var[i],) = model.predict(windows[t0 - d + 1][None])
    return mu, var


def forecasts(df: DataFrame, name: str, horizons: tuple[int, ...] = (1,), steps: int = 50, d: int = 64, **options) -> DataFrame:
    """Forecasts of a named rival for the last ``steps`` ticks of every sensor, with its costs."""

    def run(table: pa.Table) -> pa.Table:
        order = np.argsort(table["pos"].to_numpy(), kind="stable")
        c, sensor = table["value"].to_numpy()[order], table["sensor_id"][0].as_py()
        del order
        return _table([(sensor, *r) for r in trained(c, len(c) - steps, name, horizons, steps, d, options)])

    return series.spread(df.select("sensor_id", "pos", "value"), "sensor_id").groupBy("sensor_id").applyInArrow(run, SCHEMA)


def naive(df: DataFrame, kind: str, h: int = 1, period: int = 24) -> DataFrame:
    """(sensor_id, t0, h, mu, y): persistence, seasonal_naive or the mean of all values up to t0."""
    if kind == "persistence":
        mu = F.col("value")
    elif kind == "seasonal_naive":
        mu = F.lag("value", period - h).over(by_pos())
    else:
        mu = F.avg("value").over(by_pos().rowsBetween(Window.unboundedPreceding, 0))
    out = df.select("sensor_id", F.col("pos").alias("t0"), F.lit(h).alias("h"), mu.alias("mu"), F.lead("value", h).over(by_pos()).alias("y"))
    return out.where(F.col("mu").isNotNull() & F.col("y").isNotNull())
