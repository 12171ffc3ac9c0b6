import pytest

from nearcast import registry
from nearcast import workloads as wl
from nearcast.operators import predict
from nearcast.params import PAPER, SMALL, Params

SF = "/root/testdata/sf0.001"
FAR = PAPER.but(horizons=(1, 5, 10, 15, 20, 25, 30))
WHOLE = {
    "w1_search_time": ("search_time", (PAPER,)),
    "w4_accuracy_offline": ("accuracy", (FAR, wl.OFFLINE, 200)),
    "w5_accuracy_online": ("accuracy", (FAR, wl.ONLINE, 200)),
    "w6_ablation": ("ablation", (PAPER, 200, ("mean", "gp"))),
    "w7_running_time": ("running_time", (PAPER, wl.OFFLINE + wl.ONLINE, 200)),
    "w8_scalability": ("scalability", (PAPER, (1, 4, 40))),
    "w9_active_points": ("active_points", ((8, 16, 32, 64, 128), 1, 200)),
}


@pytest.mark.parametrize("name", WHOLE)
def test_experiments_are_registered_whole(name, monkeypatch):
    f, settings = WHOLE[name]
    monkeypatch.setattr(wl, "li_flag_day", lambda s, d: "view")
    monkeypatch.setattr(registry.series, "planted", lambda df, *a: df)
    monkeypatch.setattr(wl, f, lambda *a: tuple(x for x in a if x not in (None, "view")))
    assert registry.QUERIES[name](None, "") == settings


def test_search_time_has_continuous_steps(spark):
    df = spark.createDataFrame([("a", i, float(i * i % 37)) for i in range(120)], "sensor_id string, pos long, value double")
    rows = wl.search_time(spark, df, SMALL, (2,), ("index", "cascade"), 5).collect()
    got = {r.strategy: r.rows for r in rows}
    assert got == {"index": 2 * len(SMALL.lengths), "cascade": 2 * len(SMALL.lengths), "continuous": 5 * 2 * len(SMALL.lengths)}


@pytest.mark.parametrize("name", ["chain_map", "grid", "recovery_weight"])
def test_parameter_queries_read_a_given_table(spark, name):
    got = registry.QUERIES[name](spark, SF)
    assert got.inputFiles() and "sensor_id" in got.columns and got.count() > 0


def test_grid_has_the_cells_that_a_history_fills(spark):
    df = spark.createDataFrame([(s, i, 0.0) for s, n in (("a", 40), ("b", 13), ("c", 9)) for i in range(n)], "sensor_id string, pos long, value double")
    p = Params(rho=2, omega=4, lengths=(8, 16), ks=(2, 4))
    assert sorted(map(tuple, predict.grid(df, p).collect())) == [("a", 2, 8, 0.25), ("a", 2, 16, 0.25), ("a", 4, 8, 0.25), ("a", 4, 16, 0.25), ("b", 2, 8, 0.5), ("b", 4, 8, 0.5)]
