"""The continuous forecaster as a stateful stream operator, and regular ticks from raw streams.

State per sensor is one pickled ``Forecaster`` (values, weights, naps, pending forecasts, GP
parameters): for resident histories. Long histories stay in the chunk table
and are joined batch by batch (``nearcast.operators.search`` over ``foreachBatch``).
"""

from __future__ import annotations

import pickle

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from nearcast.functions.forecaster import Forecaster
from nearcast.operators.predict import FORECASTS
from nearcast.params import Params

ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


class SensorProcessor(StatefulProcessor):
    """Takes (sensor_id, pos, value) in any order within a batch; a repeated or older pos is dropped."""

    def __init__(self, p: Params, cell: str, variant: str, warm: int, keep: int | None = None) -> None:
        self.p, self.cell, self.variant, self.warm, self.keep = p, cell, variant, warm, keep

    def init(self, handle) -> None:
        self.blob = handle.getValueState("forecaster", "data binary, next long")

    def handleInputRows(self, key, rows, timerValues):
        if self.blob.exists():
            data, upcoming = self.blob.get()
            f = pickle.loads(data)
        else:
            f, upcoming = Forecaster(self.p, self.cell, self.variant, self.keep), 0
        got = pd.concat(list(rows)).drop_duplicates("pos").sort_values("pos")
        got = got[got.pos >= upcoming]
        out = []
        for pos, value in zip(got.pos.tolist(), got.value.tolist(), strict=True):
            made = f.tick(value, predict=pos >= self.warm)
            out += [(key[0], pos, h, mu, var, n) for h, mu, var, n in made]
            upcoming = pos + 1
        self.blob.update((pickle.dumps(f), upcoming))
        yield pd.DataFrame(out, columns=["sensor_id", "t0", "h", "mu", "var", "n_neighbours"]).astype({"t0": "int64", "h": "int32", "mu": "float64", "var": "float64", "n_neighbours": "int32"})

    def close(self) -> None:
        pass


def forecasts(stream: DataFrame, p: Params, cell: str = "mean", variant: str = "adaptive", warm: int = 0, keep: int | None = None) -> DataFrame:
    """(sensor_id, t0, h, mu, var, n_neighbours) of a stream of (sensor_id, pos, value), append mode.

    Needs the RocksDB state store provider. Positions of a sensor have to arrive in order from batch
    to batch, as closed ticks do. ``keep`` bounds the history that a sensor's state holds.
    """
    return stream.select("sensor_id", "pos", "value").groupBy("sensor_id").transformWithStateInPandas(SensorProcessor(p, cell, variant, warm, keep), FORECASTS, "Append", "None")


def ticks(stream: DataFrame, every: str, late: str) -> DataFrame:
    """Closed ticks of raw readings: event time is cast to timestamp, later readings than ``late`` are dropped."""
    timed = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return timed.groupBy(F.window("ts", every), "sensor_id").agg(F.avg("value").alias("value"), F.count(F.lit(1)).alias("n")).select("sensor_id", F.col("window.start").alias("ts"), "value", "n")


def outages(stream: DataFrame, gap: str, late: str) -> DataFrame:
    """Spells of readings that no gap of ``gap`` interrupts; what lies between them are outages."""
    timed = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return timed.groupBy(F.session_window("ts", gap), "sensor_id").agg(F.count(F.lit(1)).alias("n")).select("sensor_id", F.col("session_window.start").alias("first"), F.col("session_window.end").alias("last"), "n")


def scored(forecast: DataFrame, truth: DataFrame, tick: str, late: str) -> DataFrame:
    """Interval join of two streams: each forecast (sensor_id, for_ts, mu, var) with the truth of its tick."""
    f = forecast.withWatermark("for_ts", late).alias("f")
    y = truth.withWatermark("ts", late).alias("y")
    near = F.expr(f"f.sensor_id = y.sensor_id and y.ts >= f.for_ts and y.ts < f.for_ts + interval {tick}")
    return f.join(y, near).select("f.sensor_id", "f.for_ts", "f.mu", "f.var", F.col("y.value").alias("y"))
