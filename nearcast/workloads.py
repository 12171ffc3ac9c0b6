"""Series views over the given tables, and the experiment workloads on them.

Each view has its DuckDB text in ``SQL``; both give (sensor_id, pos, value) with the same values.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.baselines import forecasts as rival
from nearcast.operators import measures, predict, search, series
from nearcast.params import PAPER, SMALL, Params

DAY, WEEK = 86_400, 7 * 86_400


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ev_type_seq(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each type in order, values in cents."""
    e = table(spark, sf_dir, "events").select("event_type", "ts", "event_id", F.round(F.col("value") * 100).alias("value"))
    r = series.readings(e, "event_type", F.struct("ts", "event_id"), "value")
    return series.number(r, "ts")


def ev_type_hour(spark: SparkSession, sf_dir: str, fill: str = "linear") -> DataFrame:
    e = table(spark, sf_dir, "events").select("event_type", "ts", F.round(F.col("value") * 100).alias("value"))
    return series.resample(series.readings(e, "event_type", "ts", "value"), 3_600, "avg", fill)


def ev_all_10min(spark: SparkSession, sf_dir: str, fill: str = "linear") -> DataFrame:
    e = table(spark, sf_dir, "events").select("ts", F.round(F.col("value") * 100).alias("value"))
    return series.resample(series.readings(e, F.lit("all"), "ts", "value"), 600, "avg", fill)


def ev_user_seq(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select("user_id", "ts", "event_id", F.round(F.col("value") * 100).alias("value"))
    return series.number(series.readings(e, "user_id", F.struct("ts", "event_id"), "value"), "ts")


def li_flag_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = table(spark, sf_dir, "lineitem").select(F.concat_ws("|", "l_returnflag", "l_linestatus").alias("s"), "l_shipdate", "l_quantity")
    return series.resample(series.readings(li, "s", "l_shipdate", "l_quantity"), DAY, "sum", "zero")


def li_nation_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    s, n = table(spark, sf_dir, "supplier"), table(spark, sf_dir, "nation")
    li = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_shipdate", "l_quantity")
    j = li.join(s.select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey")).join(n.select("n_nationkey", "n_name"), F.col("s_nationkey") == F.col("n_nationkey"))
    return series.resample(series.readings(j, "n_name", "l_shipdate", "l_quantity"), DAY, "sum", "zero")


def li_supp_week(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_shipdate", "l_quantity")
    return series.resample(series.readings(li, "l_suppkey", "l_shipdate", "l_quantity"), WEEK, "sum", "zero")


def ord_prio_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_orderpriority", "o_orderdate", F.round(F.col("o_totalprice") * 100).alias("v"))
    return series.resample(series.readings(o, "o_orderpriority", "o_orderdate", "v"), DAY, "sum", "zero")


def ord_seg_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    o, c = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate"), table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    j = o.join(c, F.col("o_custkey") == F.col("c_custkey")).withColumn("one", F.lit(1.0))
    return series.resample(series.readings(j, "c_mktsegment", "o_orderdate", "one"), DAY, "sum", "zero")


VIEWS = {f.__name__: f for f in (ev_type_seq, ev_type_hour, ev_all_10min, ev_user_seq, li_flag_day, li_nation_day, li_supp_week, ord_prio_day, ord_seg_day)}


def _binned(sensor: str, ts: str, value: str, source: str, every: int, agg: str) -> str:
    """Bins with a zero-filled calendar."""
    return (
        f"(WITH b AS (SELECT {sensor} AS sensor_id, CAST(floor(epoch({ts}) / {every}) AS BIGINT) AS tick, {agg}({value})::DOUBLE AS value FROM {source} GROUP BY 1, 2), "
        "s AS (SELECT sensor_id, min(tick) AS f, max(tick) AS l FROM b GROUP BY 1), "
        "c AS (SELECT sensor_id, f, unnest(range(f, l + 1)) AS tick FROM s) "
        "SELECT sensor_id, c.tick - f AS pos, coalesce(b.value, 0) AS value FROM c LEFT JOIN b USING (sensor_id, tick))"
    )


SQL = {
    "ev_type_seq": "(SELECT event_type AS sensor_id, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) - 1 AS pos, round(value * 100)::DOUBLE AS value FROM events)",
    "ev_user_seq": "(SELECT user_id::VARCHAR AS sensor_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS pos, round(value * 100)::DOUBLE AS value FROM events)",
    "ev_type_hour_zero": _binned("event_type", "ts", "round(value * 100)", "events", 3_600, "avg"),
    "ev_all_10min_zero": _binned("'all'", "ts", "round(value * 100)", "events", 600, "avg"),
    "li_flag_day": _binned("l_returnflag || '|' || l_linestatus", "l_shipdate", "l_quantity", "lineitem", DAY, "sum"),
    "li_nation_day": _binned("n_name", "l_shipdate", "l_quantity", "lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey", DAY, "sum"),
    "li_supp_week": _binned("l_suppkey::VARCHAR", "l_shipdate", "l_quantity", "lineitem", WEEK, "sum"),
    "ord_prio_day": _binned("o_orderpriority", "o_orderdate", "round(o_totalprice * 100)", "orders", DAY, "sum"),
    "ord_seg_day": _binned("c_mktsegment", "o_orderdate", "1", "orders JOIN customer ON o_custkey = c_custkey", DAY, "sum"),
}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Adaptive GP forecasts of every event type's last ticks, with their truths."""
    df = series.znorm(ev_type_seq(spark, sf_dir)).select("sensor_id", "pos", "value")
    return predict.with_truth(predict.replay(df, SMALL, 8, "gp", "adaptive"), df)


def _timed(make) -> tuple[float, int]:
    began = time.perf_counter()
    n = make().count()
    return time.perf_counter() - began, n


# --- experiment workloads; each returns one row per setting ------------------------------------


def search_time(spark: SparkSession, df: DataFrame, p: Params = PAPER, ks=(8, 16, 32, 64, 128), strategies=("index", "scan", "scan_full", "cascade"), steps: int = 100) -> DataFrame:
    """W1: seconds of one search step of all sensors, by strategy and k; ``continuous`` is the mean of ``steps`` steps."""
    req = search.random_requests(df, p)
    rows = []
    for k in ks:
        for s in strategies:
            sec, n = _timed(lambda s=s, k=k: search.suffix_knn(df, req, p.but(ks=(k,)), s))
            rows.append((s, k, sec, n))
        sec, n = _timed(lambda k=k: search.continuous(df, p.but(ks=(k,)), steps))
        rows.append(("continuous", k, sec / steps, n))
    return spark.createDataFrame(rows, "strategy string, k int, seconds double, rows long")


def filter_power(df: DataFrame, p: Params = PAPER) -> DataFrame:
    """W2: survivors of each bound, by its own threshold, over random probes of all sensors (kernel form)."""
    req = search.random_requests(df, p)
    return survivors_by_kernel(df, req, p)


def survivors_by_kernel(df: DataFrame, req: DataFrame, p: Params) -> DataFrame:
    """(bound, survivors, candidates, queries, verify_ms) by the kernels, chunk by chunk."""
    import numpy as np
    import pyarrow as pa

    from nearcast.functions import kernels

    rows = search.with_requests(series.chunk(df, p), req, p).select("first_pos", "own_lo", "own_hi", "vals", "t0", "probe")

    def run(it):
        for batch in it:
            out = []
            for i in range(batch.num_rows):
                first, lo, hi = (batch.column(j)[i].as_py() for j in range(3))
                c, t0 = batch.column(3)[i].values.to_numpy(zero_copy_only=False), batch.column(4)[i].as_py()
                probe = batch.column(5)[i].values.to_numpy(zero_copy_only=False)
                c = c[: t0 - first + 1]
                index = kernels.TileIndex(c, p.rho, p.omega)
                index.build(probe, t0)
                tb = index.bounds(p.lengths)
                for d in p.lengths:
                    lowest, last = lo - d + 1 - first, min(hi - d + 1, t0 - d + 1 - p.h) - first
                    for kind in ("q", "c", "max"):
                        began = time.perf_counter()
                        _, _, info = kernels.knn(c, probe, d, p.k, last, p.rho, kernels.chosen(tb[d], kind), "bound", None, lowest)
                        out.append((kind, info["survivors"], info["candidates"], (time.perf_counter() - began) * 1000))
            cols = list(zip(*out, strict=True)) if out else [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(np.array(x) if j else list(x), t) for j, (x, t) in enumerate(zip(cols, (pa.string(), pa.int64(), pa.int64(), pa.float64()), strict=True))], names=["bound", "survivors", "candidates", "ms"])

    counted = rows.mapInArrow(run, "bound string, survivors long, candidates long, ms double")
    return counted.groupBy("bound").agg(F.sum("survivors").alias("survivors"), F.sum("candidates").alias("candidates"), F.count(F.lit(1)).alias("queries"), F.sum("ms").alias("verify_ms"))


def bound_cost(spark: SparkSession, df: DataFrame, p: Params = PAPER, steps: int = 20) -> DataFrame:
    """W3: (sensor_id, way, point_ops, seconds) of bounds for ``steps`` consecutive probes: direct, built, slid."""
    import numpy as np
    import pyarrow as pa

    from nearcast.functions import kernels

    def run(t: pa.Table) -> pa.Table:
        from collections import Counter

        c = t["value"].to_numpy()[np.argsort(t["pos"].to_numpy())]
        start = len(c) - steps
        out = []
        if start > p.longest:
            for way in ("direct", "build", "slide"):
                began, count = time.perf_counter(), Counter()
                index = kernels.TileIndex(c[: start + 1].copy(), p.rho, p.omega)
                index.build(c[start - p.longest + 1 : start + 1], start)
                if way == "slide":
                    index.count.clear()
                    began = time.perf_counter()
                for t0 in range(start + 1, len(c)):
                    if way == "direct":
                        for d in p.lengths:
                            kernels.direct_bounds(c[: t0 + 1], c[t0 - p.longest + 1 : t0 + 1], d, p.rho, count)
                    elif way == "build":
                        index = kernels.TileIndex(c[: t0 + 1].copy(), p.rho, p.omega)
                        index.build(c[t0 - p.longest + 1 : t0 + 1], t0)
                        index.bounds(p.lengths)
                        count.update(index.count)
                    else:
                        index.slide(float(c[t0]))
                        index.bounds(p.lengths)
                if way == "slide":
                    count.update(index.count)
                out.append((t["sensor_id"][0].as_py(), way, int(sum(count.values())), time.perf_counter() - began))
        cols = list(zip(*out, strict=True)) if out else [[]] * 4
        return pa.table({n: pa.array(x, k) for n, x, k in zip(("sensor_id", "way", "point_ops", "seconds"), cols, (pa.string(), pa.string(), pa.int64(), pa.float64()), strict=True)})

    return series.spread(df.select("sensor_id", "pos", "value"), "sensor_id").groupBy("sensor_id").applyInArrow(run, "sensor_id string, way string, point_ops long, seconds double")


OFFLINE = ("projected_gp", "inducing_gp", "lowrank_svr", "sgd_svr", "sgd_robust")
ONLINE = ("lazy_knn", "seasonal_full", "seasonal_tail", "online_svr", "online_robust")


def accuracy(df: DataFrame, p: Params, rivals=OFFLINE, steps: int = 50, period: int = 7) -> DataFrame:
    """W4, W5: (method, h, mae, mnlpd, coverage90, n) of both predictors and of rivals on the last ticks."""
    z = series.znorm(df).select("sensor_id", "pos", "value")
    out = None
    runs = [("gp cells", predict.replay(z, p, steps, "gp")), ("mean cells", predict.replay(z, p, steps, "mean"))]
    runs += [(n, rival(z, n, p.horizons, steps, min(64, p.longest), **({"period": period} if n.startswith("seasonal") else {}))) for n in rivals]
    for name, f in runs:
        part = measures.scores(predict.with_truth(f.select("sensor_id", "t0", "h", "mu", "var"), z), "h").withColumn("method", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


def ablation(df: DataFrame, p: Params, steps: int = 50, cells=("mean", "gp")) -> DataFrame:
    """W6: (cell, variant, h, mae, mnlpd, coverage90, n) of adaptive, fixed and single."""
    z = series.znorm(df).select("sensor_id", "pos", "value")
    out = None
    for cell in cells:
        for variant in ("adaptive", "fixed", "single"):
            part = measures.scores(predict.with_truth(predict.replay(z, p, steps, cell, variant), z), "h").withColumns({"cell": F.lit(cell), "variant": F.lit(variant)})
            out = part if out is None else out.unionByName(part)
    return out


def running_time(spark: SparkSession, df: DataFrame, p: Params, rivals=OFFLINE + ONLINE, steps: int = 5) -> DataFrame:
    """W7: (method, train_s, predict_ms) per sensor and request."""
    z = series.znorm(df).select("sensor_id", "pos", "value")
    out = None
    for name in rivals:
        f = rival(z, name, (p.h,), steps, min(64, p.longest))
        part = f.agg(F.lit(name).alias("method"), F.avg("train_s").alias("train_s"), F.avg("predict_ms").alias("predict_ms"))
        out = part if out is None else out.unionByName(part)
    rows = []
    sensors = max(1, z.select("sensor_id").distinct().count())
    for cell in ("gp", "mean"):
        sec, _ = _timed(lambda cell=cell: predict.replay(z, p, steps, cell))
        rows.append((f"{cell} cells", 0.0, sec * 1000 / sensors / steps))
    return out.unionByName(spark.createDataFrame(rows, "method string, train_s double, predict_ms double"))


def scalability(spark: SparkSession, df: DataFrame, p: Params, times=(1, 4, 40), memory: int = 6 << 30) -> DataFrame:
    """W8: (sensors, fraction, seconds, capacity): total time as sensors grow, and what a memory holds."""
    rows = []
    for n in times:
        big = series.replicate(df, n)
        for fraction in (1.0, 0.1):
            cut = big if fraction == 1.0 else series.number(series.thin(big, fraction).withColumnRenamed("pos", "ts"), "ts")
            req = search.requests(cut, p)
            sec, _ = _timed(lambda cut=cut, req=req: predict.forecast(cut, req, p))
            m = measures.capacity(big, p, memory, fraction).first()
            rows.append((m.sensors, fraction, sec, m.capacity))
    return spark.createDataFrame(rows, "sensors long, fraction double, seconds double, capacity long")


def active_points(df: DataFrame, sizes=(8, 16, 32, 64, 128), h: int = 1, steps: int = 50) -> DataFrame:
    """W9: (active, train_s, mae) of the projected process as its active set grows."""
    z = series.znorm(df).select("sensor_id", "pos", "value")
    out = None
    for a in sizes:
        f = predict.with_truth(rival(z, "projected_gp", (h,), steps, 24, active=a), z)
        part = f.agg(F.lit(a).alias("active"), F.avg("train_s").alias("train_s"), F.avg(F.abs(F.col("mu") - F.col("y"))).alias("mae"))
        out = part if out is None else out.unionByName(part)
    return out
