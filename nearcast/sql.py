"""SQL surface: scalar functions, table functions and composed aggregates."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, udtf
from pyspark.sql.types import DoubleType, IntegerType, LongType, StringType, StructType

from nearcast.functions import forecaster, kernels
from nearcast.operators import search
from nearcast.params import Params


def _lists(x: pa.Array) -> list[np.ndarray | None]:
    return [None if v is None else np.array(v, float) for v in x.to_pylist()]


def dtw_arrow(q: pa.Array, c: pa.Array, rho: pa.Array) -> pa.Array:
    return pa.array([None if a is None or b is None or r is None else float(kernels.banded_block(a, b[None], r)[0]) for a, b, r in zip(_lists(q), _lists(c), rho.to_pylist(), strict=True)], pa.float64())


def lb_arrow(q: pa.Array, c: pa.Array, rho: pa.Array) -> pa.Array:
    out = []
    for a, b, r in zip(_lists(q), _lists(c), rho.to_pylist(), strict=True):
        if a is None or b is None or r is None:
            out.append(None)
            continue
        lo, hi = kernels.running_envelope(a, r)
        blo, bhi = kernels.running_envelope(b, r)
        out.append(float(max(kernels.excess(b, lo, hi).sum(), kernels.excess(a, blo, bhi).sum())))
    return pa.array(out, pa.float64())


class SuffixKnn:
    """Neighbours of the probe at the end of one sensor's readings."""

    @staticmethod
    def analyze(readings: AnalyzeArgument, rho: AnalyzeArgument, omega: AnalyzeArgument, lengths: AnalyzeArgument, k: AnalyzeArgument) -> AnalyzeResult:
        names = [f.name for f in readings.dataType.fields]
        if not {"sensor_id", "pos", "value"} <= set(names):
            raise ValueError("readings needs sensor_id, pos and value")
        return AnalyzeResult(StructType().add("sensor_id", StringType()).add("t0", LongType()).add("d", IntegerType()).add("rank", IntegerType()).add("t", LongType()).add("dist", DoubleType()))

    def __init__(self) -> None:
        self.values, self.sensor, self.p = [], None, None

    def eval(self, readings, rho, omega, lengths, k) -> Iterator[tuple]:
        self.sensor = readings["sensor_id"]
        self.values.append((readings["pos"], readings["value"]))
        self.p = Params(rho=rho, omega=omega, lengths=tuple(int(x) for x in lengths.split(",")), ks=(k,))
        return iter(())

    def terminate(self) -> Iterator[tuple]:
        if self.p is not None:
            c = np.array([v for _, v in sorted(self.values)])
            t0 = len(c) - 1
            if len(c) >= self.p.longest:
                for d, t, dist, _ in search.chunk_searches([(c, 0, 0, t0, c[-self.p.longest :], t0, None)], self.p, "index")[0]:
                    for i, (a, b) in enumerate(zip(t.tolist(), dist.tolist(), strict=True)):
                        yield self.sensor, t0, d, i + 1, a, b


class ForecastTable:
    """Continuous forecasts of the last ``steps`` ticks of one sensor's readings."""

    @staticmethod
    def analyze(readings: AnalyzeArgument, steps: AnalyzeArgument, rho: AnalyzeArgument, omega: AnalyzeArgument, lengths: AnalyzeArgument, ks: AnalyzeArgument) -> AnalyzeResult:
        return AnalyzeResult(StructType().add("sensor_id", StringType()).add("t0", LongType()).add("h", IntegerType()).add("mu", DoubleType()).add("var", DoubleType()))

    def __init__(self) -> None:
        self.values, self.sensor, self.args = [], None, None

    def eval(self, readings, steps, rho, omega, lengths, ks) -> Iterator[tuple]:
        self.sensor, self.args = readings["sensor_id"], (steps, rho, omega, lengths, ks)
        self.values.append((readings["pos"], readings["value"]))
        return iter(())

    def terminate(self) -> Iterator[tuple]:
        if self.args is not None:
            steps, rho, omega, lengths, ks = self.args
            p = Params(rho=rho, omega=omega, lengths=tuple(int(x) for x in lengths.split(",")), ks=tuple(int(x) for x in ks.split(",")))
            c = np.array([v for _, v in sorted(self.values)])
            for t0, h, mu, var, _ in forecaster.replay(c, max(1, len(c) - steps), steps, p):
                yield self.sensor, t0, h, mu, var


def register(spark: SparkSession) -> None:
    """``dtw_banded(q, c, rho)``, ``lb_max(q, c, rho)``, ``suffix_knn(TABLE ...)``, ``forecast(TABLE ...)``, ``mnlpd(mu, var, y)``."""
    spark.udf.register("dtw_banded", F.arrow_udf(dtw_arrow, "double"))
    spark.udf.register("lb_max", F.arrow_udf(lb_arrow, "double"))
    spark.udtf.register("suffix_knn", udtf(SuffixKnn))
    spark.udtf.register("forecast", udtf(ForecastTable))

    @F.pandas_udf("double")
    def mnlpd(mu: pd.Series, var: pd.Series, y: pd.Series) -> float:
        return float((0.5 * np.log(2 * np.pi * var) + (y - mu) ** 2 / (2 * var)).mean())

    spark.udf.register("mnlpd", mnlpd)

