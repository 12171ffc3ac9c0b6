"""DataFrame operators, streams, SQL surface and stores on small series."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from nearcast.baselines import MODELS
from nearcast.baselines import forecasts as rival
from nearcast.functions import forecaster
from nearcast.operators import measures, predict, relational, search, series
from nearcast.params import Params
from nearcast.plans import cost
from nearcast.sources import tables
from nearcast.streaming import forecaster as streaming

P = Params(rho=2, omega=4, lengths=(8, 16), ks=(2, 4), horizons=(1, 2))


@pytest.fixture(scope="module")
def df(spark):
    r = np.random.default_rng(4)
    rows = [(s, i, float(abs(i % 12 * 2 - 12) + r.integers(0, 4))) for s, n in (("a", 150), ("b", 90), ("short", 10)) for i in range(n)]
    return spark.createDataFrame(rows + [("flat", i, 3.0) for i in range(60)], "sensor_id string, pos long, value double").cache()


def rows(x):
    return sorted(map(tuple, x.collect()))


def test_strategies_and_engines_agree(df):
    req = search.requests(df, P)
    want = rows(search.suffix_knn(df, req, P, "scan", "sql"))
    assert {r[0] for r in want} == {"a", "b", "flat"}
    for strategy in ("index", "direct", "cascade", "scan"):
        assert rows(search.suffix_knn(df, req, P, strategy)) == want
    assert rows(search.suffix_knn(df, req, P.but(tiles_per_chunk=5), "index")) == want
    assert rows(search.suffix_knn(df, req, P, "index", "sql")) == want
    assert rows(search.suffix_knn(df.limit(0), req, P)) == []
    apart = search.suffix_knn(df, req, P.but(exclude_overlap=True)).where("t + d > t0 - d + 1")
    assert apart.count() == 0


def test_continuous_equals_single_steps(df):
    got = search.continuous(df, P, 4)
    last = df.groupBy("sensor_id").agg(F.max("pos").alias("last"))
    for back in range(4):
        cut = df.join(last, "sensor_id").where(F.col("pos") <= F.col("last") - back).drop("last")
        want = rows(search.suffix_knn(cut, search.requests(cut, P), P))
        own = rows(got.join(last, "sensor_id").where(F.col("t0") == F.col("last") - back).drop("last"))
        assert own == want


def test_znorm_of_a_constant_and_resample(spark, df):
    z = series.znorm(df)
    assert {r.value for r in z.where("sensor_id = 'flat'").collect()} == {0.0}
    raw = spark.createDataFrame([("s", "2024-01-01 00:00:00", 1.0), ("s", "2024-01-01 03:10:00", 4.0), ("s", None, 9.0), ("s", "2024-01-01 03:00:00", float("nan"))], "k string, t string, v double")
    r = series.readings(raw.withColumn("t", F.to_timestamp("t")), "k", "t", "v")
    assert rows(series.resample(r, 3600)) == [("s", i, 1.0 + i) for i in range(4)]
    assert [x[2] for x in rows(series.resample(r, 3600, fill="locf"))] == [1.0, 1.0, 1.0, 4.0]
    assert rows(series.resample(r, 3600, fill="none")) == [("s", 0, 1.0), ("s", 3, 4.0)]


def test_replay_equals_the_pure_function(df):
    for variant in ("adaptive", "fixed", "single"):
        got = {(r.sensor_id, r.t0, r.h): (r.mu, r.var) for r in predict.replay(df, P, 6, "mean", variant).collect()}
        c = np.array([r.value for r in df.where("sensor_id = 'a'").orderBy("pos").collect()])
        for t0, h, mu, var, _ in forecaster.replay(c, len(c) - 6, 6, P, "mean", variant):
            assert got["a", t0, h] == (mu, var)


def test_gp_cells_agree_with_the_kernel(df):
    from nearcast.functions import gp

    req = search.requests(df.where("sensor_id = 'a'"), P)
    packed = predict.packed(search.suffix_knn(df, req, P), df, req, P)
    got = {(r.h, r.k, r.d): r.mu for r in predict.gp_cell(packed, P).collect()}
    for r in packed.collect():
        for k in P.ks:
            assert got[r.h, k, r.d] == gp.cell(np.array(r.x0), np.array(r.x[:k]), np.array(r.y[:k]), None, P.steps, P.first_steps, P.var_floor)[0]


@pytest.mark.parametrize("name", sorted(MODELS))
def test_rivals_forecast_a_seasonal_series(df, name):
    options = {"period": 12} if name.startswith("seasonal") else {}
    f = predict.with_truth(rival(df.where("sensor_id = 'a'"), name, (1, 2), 20, 24, **options).select("sensor_id", "t0", "h", "mu", "var"), df)
    m = measures.scores(f, "sensor_id").first()
    assert m.n == 39 and m.mae < 3.2 and np.isfinite(m.mnlpd)


def test_streamed_forecasts_equal_replay(spark, df, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", streaming.ROCKSDB)
    src = str(tmp_path / "in")
    steps = df.where("sensor_id in ('a', 'b')")
    for lo, hi in ((0, 60), (60, 80), (80, 200)):  # files in order, rows within one not
        steps.where(F.col("pos").between(lo, hi - 1)).coalesce(1).orderBy(F.desc("pos")).write.mode("append").parquet(f"{src}/{lo:03d}")
    stream = spark.readStream.schema(tables.POINTS).option("maxFilesPerTrigger", 1).parquet(f"{src}/*")
    q = streaming.forecasts(stream, P, warm=70).writeStream.format("memory").queryName("made").option("checkpointLocation", str(tmp_path / "c")).outputMode("append").start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    got = {(r.sensor_id, r.t0, r.h): r.mu for r in spark.table("made").collect()}
    for s in "ab":
        c = np.array([r.value for r in df.where(F.col("sensor_id") == s).orderBy("pos").collect()])
        f = forecaster.Forecaster(P)
        want = {}
        for i, v in enumerate(c):
            want |= {(s, i, h): mu for h, mu, _, _ in f.tick(v, i >= 70)}
        assert {k: v for k, v in got.items() if k[0] == s} == pytest.approx(want)


def test_late_readings_are_dropped(spark, tmp_path):
    src = str(tmp_path / "in")
    for i, batch in enumerate(([("s", "2024-01-01 00:05:00", 1.0), ("s", "2024-01-01 02:00:00", 2.0)], [("s", "2024-01-01 03:00:00", 2.5)], [("s", "2024-01-01 00:06:00", 99.0), ("s", "2024-01-01 05:00:00", 3.0)], [("s", "2024-01-01 09:00:00", 4.0)])):
        spark.createDataFrame(batch, "sensor_id string, ts string, value double").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.parquet(f"{src}/{i}")
    stream = spark.readStream.schema(tables.READINGS).option("maxFilesPerTrigger", 1).parquet(f"{src}/*")
    q = streaming.ticks(stream, "1 hour", "30 minutes").writeStream.format("memory").queryName("ticked").option("checkpointLocation", str(tmp_path / "c")).outputMode("append").start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    assert [(r.value, r.n) for r in spark.table("ticked").orderBy("ts").collect()][:2] == [(1.0, 1), (2.0, 1)]


def test_sql_surface(spark, df):
    from nearcast.sql import register

    register(spark)
    df.createOrReplaceTempView("points")
    got = rows(spark.sql("SELECT * FROM suffix_knn(readings => TABLE(points) PARTITION BY sensor_id ORDER BY pos, rho => 2, omega => 4, lengths => '8,16', k => 4)"))
    want = rows(search.suffix_knn(df, search.requests(df, P.but(horizons=(1,))), P.but(horizons=(1,))))
    assert got == want
    n = spark.sql("SELECT count(*) n FROM forecast(readings => TABLE(points) PARTITION BY sensor_id ORDER BY pos, steps => 3, rho => 2, omega => 4, lengths => '8,16', ks => '2,4')").first().n
    assert n == 12
    assert spark.sql("SELECT mnlpd(a, b, c) v FROM VALUES (1D, 1D, 1D) AS t(a, b, c)").first().v == pytest.approx(0.5 * np.log(2 * np.pi))


def test_stores(spark, df, tmp_path):
    tables.write_chunks(df, str(tmp_path / "chunks"), P, 4)
    assert tables.read_chunks(spark, str(tmp_path / "chunks"), ["a"], 40, 4).select("sensor_id").distinct().collect()[0][0] == "a"
    f = predict.replay(df, P, 3).cache()
    for batch in (f, f.withColumn("mu", F.lit(1.0)).where("sensor_id = 'a'"), f.withColumn("mu", F.lit(1.0)).where("sensor_id = 'a'")):
        tables.upsert_forecasts(batch, str(tmp_path / "f"))
    for i in range(4):  # folded on the way; repeated keys within a batch leave one row
        tables.upsert_forecasts(f.unionByName(f).where("sensor_id = 'b'").withColumn("mu", F.lit(float(i))), str(tmp_path / "f"), most=3)
    assert {r.mu for r in tables.read_forecasts(spark, str(tmp_path / "f")).where("sensor_id = 'b'").collect()} == {3.0} and len(list((tmp_path / "f").iterdir())) <= 3
    out = tables.read_forecasts(spark, str(tmp_path / "f"))
    assert out.count() == f.count() and {r.mu for r in out.where("sensor_id = 'a'").collect()} == {1.0}
    tables.register_replay(spark)
    assert spark.read.format("sensor_replay").option("sensors", 3).option("points", 20).load().count() == 60


def test_relational_helpers(spark):
    a = spark.createDataFrame([(1, 5, "x"), (1, 1, "y"), (2, 3, "z")], "k int, ts int, v string")
    b = spark.createDataFrame([(1, 2, 20), (1, 5, 50), (2, 9, 90)], "k int, ts int, w int")
    assert rows(relational.as_of(a, b, "k", "ts", ["w"]).select("v", F.coalesce("w", F.lit(-1)))) == [("x", 50), ("y", -1), ("z", -1)]
    got = relational.band_join(a.select("k", "ts"), b.select("k", "ts"), "k", "ts", 3).select("k", "ts", "r_ts")
    assert rows(got) == [(1, 1, 2), (1, 5, 2), (1, 5, 5)]


def test_costs_and_capacity():
    p = Params()
    ops = cost.point_ops(1000, p)
    assert ops["direct bounds"] == 384 * 1000 and ops["scan"] == 3264 * 1000 and ops["scan_full"] == 14336 * 1000
    assert ops["direct bounds"] / ops["slide"] > 10 and cost.choose(1000, 100, p) == "index"
    assert "choice" in cost.explain_search(1000, p)
    assert measures.bytes_per_sensor(63_000, p) > 8 * 63_000


def test_parameters_are_checked():
    for bad in ({"lengths": ()}, {"rho": -1}, {"bound": "x"}, {"threshold": "y"}):
        with pytest.raises(ValueError):
            Params(**bad)


def test_neighbours_bring_their_values(df):
    """Segments and outcomes from the chunk kernel equal those joined afterwards."""
    req = search.requests(df, P, back=5)
    key = ["sensor_id", "t0", "d", "h"]
    a, b = (x.orderBy(*key).collect() for x in (predict.packed(search.suffix_knn(df, req, P), df, req, P), predict.packed_by_kernel(df, req, P)))
    assert len(a) > 0 and a == b


def test_projected_process_is_exact_while_all_points_fit():
    """With room for every point the sequential process equals ordinary conditioning."""
    from nearcast.functions import gp

    r = np.random.default_rng(2)
    x = r.normal(size=(20, 3))
    y = np.sin(x.sum(1)) + 0.1 * r.normal(size=20)
    m = MODELS["projected_gp"](active=64, novel=1e-9).fit(x, y)
    z = r.normal(size=(5, 3))
    mu, var = m.predict(z)
    s, s0 = gp.squared_distances(x, x), gp.squared_distances(z, x)
    for i in range(5):
        a, b = gp.condition(m.theta, s, s0[i], y)
        assert mu[i] == pytest.approx(a, abs=1e-3) and var[i] == pytest.approx(b, abs=1e-3)  # near copies in the set cost digits
    assert len(MODELS["projected_gp"](active=5).fit(x, y).b) == 5


def test_updating_rival_beats_its_frozen_copy_after_a_drift():
    from nearcast.baselines import run

    r = np.random.default_rng(4)
    c = np.concatenate((np.sin(np.arange(900) / 5), -2 * np.sin(np.arange(300) / 5) + 1.5)) + 0.05 * r.normal(size=1200)
    d, h, cut = 12, 1, 900
    rows = run.trained(c, cut, "online_robust", (h,), 250, d, {})
    windows = np.lib.stride_tricks.sliding_window_view(c, d)
    last = cut - d - h
    x, y = windows[: last + 1], c[d - 1 + h : d + h + last]
    frozen = MODELS["online_robust"]().fit(x - y.mean(), y - y.mean())
    t0s = np.array([t for t, *_ in rows])
    still = frozen.predict(windows[t0s - d + 1] - y.mean())[0] + y.mean()
    own = np.array([mu for _, _, mu, *_ in rows])
    truth = c[t0s + h]
    assert np.abs(own - truth).mean() < np.abs(still - truth).mean()
    # against a plain loop: fit, then learn one outcome a tick
    m = MODELS["online_robust"]().fit(x - y.mean(), y - y.mean())
    for i, t0 in enumerate(t0s[:40]):
        if i:
            m.learn((windows[t0 - d - h + 1] - y.mean())[None], c[[t0]] - y.mean())
        assert own[i] == pytest.approx(float(m.predict((windows[t0 - d + 1] - y.mean())[None])[0][0]) + y.mean())


def test_bounded_history_keeps_forecasting():
    """With a bound on the history, forecasts equal those of a forecaster that only ever had it."""
    r = np.random.default_rng(9)
    c = np.sin(np.arange(400) / 4) + 0.1 * r.normal(size=400)
    f = forecaster.Forecaster(P, "mean", "fixed", keep=60)
    for v in c:
        out = f.tick(float(v))
    assert 60 <= len(f.values) <= 2 * 60
    g = forecaster.Forecaster(P, "mean", "fixed")
    g.load(c[-len(f.values) : -1])
    for (h, mu, var, n), (hh, m, v, k) in zip(out, g.tick(float(c[-1])), strict=True):
        assert (h, n) == (hh, k) and mu == pytest.approx(m) and var == pytest.approx(v)


def test_sleeping_saves_forecasts(df):
    got = predict.naps(df.where("sensor_id = 'a'"), P.but(eta_share=0.9), 60).collect()
    assert got and all(r.offered == 60 * 4 * 2 and 0 < r.wake_ratio == r.made / r.offered <= 1 for r in got)


def test_own_cells_can_be_added():
    forecaster.CELLS["middle"] = lambda x0, x, y, state, p: (float(np.median(y)), 1.0, state)
    try:
        f = forecaster.Forecaster(P, "middle")
        f.load(np.arange(80.0) % 12)
        assert all(np.isfinite(mu) for _, mu, _, _ in f.tick(8.0))
    finally:
        del forecaster.CELLS["middle"]


def test_counts_back_over_many_rows_of_one_moment(spark):
    r = random.Random(4)
    rows = [(i, r.choice(["a", "b", None]), r.choice([None, -3, -2, 0, 1, 9, 10, 11, 20, 21, 35, 99, r.randrange(-50, 50)])) for i in range(400)]
    got = relational.count_back(spark.createDataFrame(rows, "id long, k string, t long"), "k", "t", 10, "n").collect()
    counted = lambda k, t: sum(q == k and (u is None if t is None else u is not None and t - 10 <= u <= t) for _, q, u in rows)
    assert sorted((x.id, x.n) for x in got) == [(i, counted(k, t)) for i, k, t in rows]
    assert relational.count_back(spark.createDataFrame([], "id long, k string, t long"), "k", "t", 10, "n").count() == 0
