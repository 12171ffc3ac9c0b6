"""All queries by name, with their oracle SQL where SQL can express them.

Queries run over whole views. Search queries use the small parameter set so that the relational
oracle can follow; the bench and the experiment workloads use the full one.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from nearcast import workloads as wl
from nearcast.baselines import forecasts as rival
from nearcast.baselines import naive
from nearcast.functions import bounds as B
from nearcast.functions import dtw
from nearcast.operators import measures, predict, relational, search, series, tiles
from nearcast.params import PAPER, SMALL

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}
P = SMALL
D, W, K, H = P.longest, P.omega, P.k, P.h
EV, LI = wl.SQL["ev_type_seq"], wl.SQL["li_flag_day"]
HASH = 1_000_003


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLE[name] = sql
        return f

    return put


def r6(x):
    return F.round(x, 6)


# --- series ---------------------------------------------------------------------------------------

for _name in ("ev_type_seq", "ev_user_seq", "li_flag_day", "li_nation_day", "li_supp_week", "ord_prio_day", "ord_seg_day"):
    query(f"view_{_name}", f"SELECT sensor_id, pos, value FROM {wl.SQL[_name]}")(lambda s, d, n=_name: wl.VIEWS[n](s, d))

query("series_readings", "SELECT event_type AS sensor_id, ts, value FROM events WHERE event_type IS NOT NULL AND ts IS NOT NULL AND value IS NOT NULL AND isfinite(value)")(
    lambda s, d: series.readings(wl.table(s, d, "events"), "event_type", "ts", "value")
)
query("series_melt", "SELECT s_suppkey::VARCHAR || '|' || m AS sensor_id, s_suppkey AS ts, v AS value FROM (SELECT s_suppkey, 's_acctbal' AS m, s_acctbal::DOUBLE AS v FROM supplier UNION ALL SELECT s_suppkey, 's_nationkey', s_nationkey::DOUBLE FROM supplier) WHERE v IS NOT NULL")(
    lambda s, d: series.melt(wl.table(s, d, "supplier").withColumn("ts", F.col("s_suppkey")), "s_suppkey", "ts", ["s_acctbal", "s_nationkey"])
)
query("series_resample_zero", f"SELECT sensor_id, pos, round(value, 6) AS value FROM {wl.SQL['ev_type_hour_zero']}")(lambda s, d: wl.ev_type_hour(s, d, "zero").withColumn("value", r6("value")))
query("series_resample_10min", f"SELECT sensor_id, pos, round(value, 6) AS value FROM {wl.SQL['ev_all_10min_zero']}")(lambda s, d: wl.ev_all_10min(s, d, "zero").withColumn("value", r6("value")))
_bins = "WITH b AS (SELECT event_type AS sensor_id, CAST(floor(epoch(ts) / 3600) AS BIGINT) AS tick, avg(round(value * 100)) AS value FROM events GROUP BY 1, 2), s AS (SELECT sensor_id, min(tick) AS f, max(tick) AS l FROM b GROUP BY 1), c AS (SELECT sensor_id, f, unnest(range(f, l + 1)) AS tick FROM s), j AS (SELECT sensor_id, tick - f AS pos, value FROM c LEFT JOIN b USING (sensor_id, tick)), "
query("series_resample_locf", _bins + "x AS (SELECT sensor_id, pos, last_value(value IGNORE NULLS) OVER (PARTITION BY sensor_id ORDER BY pos) AS value FROM j) SELECT sensor_id, pos, round(value, 6) AS value FROM x")(lambda s, d: wl.ev_type_hour(s, d, "locf").withColumn("value", r6("value")))
query(
    "series_resample_linear",
    _bins + "x AS (SELECT sensor_id, pos, value, last_value(value IGNORE NULLS) OVER a AS v0, first_value(value IGNORE NULLS) OVER b AS v1, last_value(CASE WHEN value IS NOT NULL THEN pos END IGNORE NULLS) OVER a AS p0, first_value(CASE WHEN value IS NOT NULL THEN pos END IGNORE NULLS) OVER b AS p1 FROM j WINDOW a AS (PARTITION BY sensor_id ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), b AS (PARTITION BY sensor_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)) SELECT sensor_id, pos, round(coalesce(value, v0 + (v1 - v0) * (pos - p0) / (p1 - p0)), 6) AS value FROM x",
)(lambda s, d: wl.ev_type_hour(s, d, "linear").withColumn("value", r6("value")))
query("series_resample_none", _bins + "y AS (SELECT sensor_id, pos, value FROM j WHERE value IS NOT NULL) SELECT sensor_id, pos, round(value, 6) AS value FROM y")(lambda s, d: wl.ev_type_hour(s, d, "none").withColumn("value", r6("value")))
query("series_znorm", f"SELECT sensor_id, pos, round((value - avg(value) OVER w) / stddev_pop(value) OVER w, 6) AS value FROM {LI} WINDOW w AS (PARTITION BY sensor_id)")(lambda s, d: series.znorm(wl.li_flag_day(s, d)).select("sensor_id", "pos", r6("value").alias("value")))


def _flat(df: DataFrame, *keep: str) -> DataFrame:
    """A segment's values folded into one exact number."""
    fold = F.aggregate("seg", F.lit(0).cast("long"), lambda a, v: (a * 31 + v.cast("long")) % HASH)
    return df.select("sensor_id", "t", fold.alias("folded"), *keep)


def _seg_sql(view: str, d: int, extra: str = "") -> str:
    return f"SELECT sensor_id, pos AS t, list(value) OVER (PARTITION BY sensor_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {d - 1} FOLLOWING) AS seg{extra} FROM {view}"


_fold = f"list_reduce(list_transform(seg, lambda v: v::BIGINT), lambda a, v: (a * 31 + v) % {HASH}, 0::BIGINT)"
query("segments", f"WITH g AS ({_seg_sql(EV, 8)}) SELECT sensor_id, t, {_fold} AS folded FROM g WHERE len(seg) = 8")(lambda s, d: _flat(series.segments(wl.ev_type_seq(s, d), 8)))
query("pairs", f"WITH g AS ({_seg_sql(EV, 8, ', lead(value, 10) OVER (PARTITION BY sensor_id ORDER BY pos) AS y')}) SELECT sensor_id, t, {_fold} AS folded, y FROM g WHERE len(seg) = 8 AND y IS NOT NULL")(lambda s, d: _flat(series.pairs(wl.ev_type_seq(s, d), 8, 3), "y"))

_size = 16 * W
_left, _right = -(-(D - 1 + P.rho) // W) * W, max(P.rho, H)
query(
    "chunk_owner",
    f"WITH v AS (SELECT * FROM {EV}), l AS (SELECT sensor_id, max(pos) AS last FROM v GROUP BY 1), c AS (SELECT sensor_id, last, unnest(range(0, last // {_size} + 1)) AS chunk_id FROM l) "
    f"SELECT c.sensor_id, chunk_id, min(pos) AS first_pos, chunk_id * {_size} AS own_lo, least(chunk_id * {_size} + {_size - 1}, any_value(last)) AS own_hi, count(*) AS n, sum(value) AS total FROM c JOIN v ON v.sensor_id = c.sensor_id AND pos >= chunk_id * {_size} - {_left} AND pos < (chunk_id + 1) * {_size} + {_right} GROUP BY c.sensor_id, chunk_id",
)(lambda s, d: series.chunk(wl.ev_type_seq(s, d), P, 16).select("sensor_id", "chunk_id", "first_pos", "own_lo", "own_hi", F.size("vals").cast("long").alias("n"), F.aggregate("vals", F.lit(0.0), lambda a, v: a + v).alias("total")))
query("holdout", f"SELECT sensor_id, pos, value, pos > max(pos) OVER (PARTITION BY sensor_id) - 100 AS held_out FROM {EV}")(lambda s, d: series.holdout(wl.ev_type_seq(s, d), 100))
query("holdout_random")(lambda s, d: series.holdout(wl.ev_type_seq(s, d), 100, "random", 7))
query("replicate", f"SELECT sensor_id || '#' || i::VARCHAR AS sensor_id, pos, value FROM {LI}, (SELECT unnest(range(0, 4)) AS i)")(lambda s, d: series.replicate(wl.li_flag_day(s, d), 4))
query("thin", f"SELECT sensor_id, pos, value FROM (SELECT *, max(pos) OVER (PARTITION BY sensor_id) AS last FROM {LI}) WHERE pos > floor((last + 1) * (1 - 0.1::DOUBLE)) - 1")(lambda s, d: series.thin(wl.li_flag_day(s, d), 0.1))
query("thin_sample")(lambda s, d: series.thin(wl.li_flag_day(s, d), 0.1, "sample"))
query("planted", f"SELECT sensor_id, pos, (value + CASE WHEN pos >= 1500 THEN -abs(pos % 7 * 2 - 7) * 40 + 420 ELSE abs(pos % 7 * 2 - 7) * 40 END + floor(pos * 5 / 100))::DOUBLE AS value FROM {LI}")(lambda s, d: series.planted(wl.li_flag_day(s, d), 7, 40, 5, 1500))

# --- distances and bounds, on consecutive pieces of every daily series ------------------------------


def _pieces(s: SparkSession, d: str, n: int = 24) -> DataFrame:
    g = series.segments(wl.li_flag_day(s, d), n, n)
    w = Window.partitionBy("sensor_id").orderBy("t")
    return g.select("sensor_id", "t", F.col("seg").alias("q"), F.lead("seg").over(w).alias("c")).where("c is not null")


_pairs_sql = f"WITH g AS ({_seg_sql(LI, 24)}), h AS (SELECT * FROM g WHERE len(seg) = 24 AND t % 24 = 0), p AS (SELECT sensor_id, t, seg AS q, lead(seg) OVER (PARTITION BY sensor_id ORDER BY t) AS c FROM h), x AS (SELECT * FROM p WHERE c IS NOT NULL) "
_env = lambda x, w: B.envelope_sql(x, P.rho, w)
_lbq, _lbc = B.outside_sql("ql", "qh", "c"), B.outside_sql("cl", "ch", "q")
_env_sql = f"y AS (SELECT *, {_env('q', 'min')} AS ql, {_env('q', 'max')} AS qh, {_env('c', 'min')} AS cl, {_env('c', 'max')} AS ch FROM x) "


def _pair_query(name: str, f, sql: str) -> None:
    query(name, sql)(lambda s, d: _pieces(s, d).select("sensor_id", "t", f(F.col("q"), F.col("c")).alias("v")))


_pair_query("sq_euclid", B.sq_euclid, _pairs_sql + "SELECT sensor_id, t, list_sum(list_transform(range(1, 25), lambda i: pow(q[i] - c[i], 2))) AS v FROM x")
_pair_query("ends_bound", B.ends, _pairs_sql + "SELECT sensor_id, t, pow(q[1] - c[1], 2) + pow(q[24] - c[24], 2) AS v FROM x")
_pair_query("lb_q", lambda q, c: B.env_q(q, c, P.rho), _pairs_sql + f", {_env_sql} SELECT sensor_id, t, {_lbq} AS v FROM y")
_pair_query("lb_c", lambda q, c: B.env_c(q, c, P.rho), _pairs_sql + f", {_env_sql} SELECT sensor_id, t, {_lbc} AS v FROM y")
_pair_query("lb_max", lambda q, c: B.env_max(q, c, P.rho), _pairs_sql + f", {_env_sql} SELECT sensor_id, t, greatest({_lbq}, {_lbc}) AS v FROM y")
_pair_query("dtw_banded", lambda q, c: dtw.banded(q, c, P.rho), _pairs_sql + f"SELECT sensor_id, t, {dtw.banded_sql('q', 'c', P.rho)} AS v FROM x")
_pair_query("dtw_full", dtw.full, _pairs_sql + f"SELECT sensor_id, t, {dtw.banded_sql('q', 'c', 24)} AS v FROM x")
_pair_query("dtw_euclid_limit", lambda q, c: dtw.banded(q, c, 0), _pairs_sql + "SELECT sensor_id, t, list_sum(list_transform(range(1, 25), lambda i: pow(q[i] - c[i], 2))) AS v FROM x")
query("envelope", f"SELECT sensor_id, pos, value, min(value) OVER w AS lo, max(value) OVER w AS hi FROM {LI} WINDOW w AS (PARTITION BY sensor_id ORDER BY pos ROWS BETWEEN {PAPER.rho} PRECEDING AND {PAPER.rho} FOLLOWING)")(lambda s, d: B.envelope(wl.li_flag_day(s, d), PAPER.rho))


def _kernel_dtw(s: SparkSession, d: str) -> DataFrame:
    """The kernel behind SQL's dtw_banded on the same pieces."""
    from nearcast.sql import register

    register(s)
    return _pieces(s, d).select("sensor_id", "t", F.expr(f"dtw_banded(q, c, {P.rho})").alias("v"))


query("dtw_kernel", ORACLE["dtw_banded"])(_kernel_dtw)


def _kernel_lb(s: SparkSession, d: str) -> DataFrame:
    from nearcast.sql import register

    register(s)
    return _pieces(s, d).select("sensor_id", "t", F.expr(f"lb_max(q, c, {P.rho})").alias("v"))


query("lb_max_kernel", ORACLE["lb_max"])(_kernel_lb)

# --- two-level table ---------------------------------------------------------------------------------

_req = f"req AS (SELECT sensor_id, max(pos) AS t0, list(value ORDER BY pos) AS probe FROM (SELECT *, max(pos) OVER (PARTITION BY sensor_id) AS last FROM v) WHERE pos > last - {D} GROUP BY sensor_id HAVING count(*) = {D})"
_env_all = f"e AS (SELECT sensor_id, pos, value, min(value) OVER w AS lo, max(value) OVER w AS hi FROM v WINDOW w AS (PARTITION BY sensor_id ORDER BY pos ROWS BETWEEN {P.rho} PRECEDING AND {P.rho} FOLLOWING))"
_tile = f"tile AS (SELECT sensor_id, pos // {W} AS r, list(value ORDER BY pos) AS vals, list(lo ORDER BY pos) AS lo, list(hi ORDER BY pos) AS hi FROM e GROUP BY 1, 2 HAVING count(*) = {W})"
_slot = (
    f"renv AS (SELECT *, {B.envelope_sql('probe', P.rho, 'min')} AS pl, {B.envelope_sql('probe', P.rho, 'max')} AS ph FROM req), "
    f"slot AS (SELECT sensor_id, t0, b, t0 - b AS e, probe[{D - W + 1} - b:{D} - b] AS q, pl[{D - W + 1} - b:{D} - b] AS ql, ph[{D - W + 1} - b:{D} - b] AS qh FROM renv, (SELECT unnest(range(0, {D - W + 1})) AS b))"
)
_tb = f"tb AS (SELECT t.sensor_id, s.t0, s.e, s.b, t.r, {B.outside_sql('s.ql', 's.qh', 't.vals')} AS lb_q, {B.outside_sql('t.lo', 't.hi', 's.q')} AS lb_c FROM tile t JOIN slot s USING (sensor_id))"
_base = f"WITH v AS (SELECT * FROM {EV}), {_req}, {_env_all}, {_tile}, {_slot}, {_tb}"
_sb = (
    f"sb AS (SELECT tb.sensor_id, t0, d, ((r + b // {W}) + 1) * {W} + b % {W} - d AS t, sum(lb_q) AS lb_q, sum(lb_c) AS lb_c, count(*) AS n FROM tb, (SELECT unnest([{', '.join(map(str, P.lengths))}]) AS d) "
    f"WHERE b // {W} < (d - b % {W}) // {W} GROUP BY 1, 2, 3, 4, b % {W} HAVING count(*) = (d - b % {W}) // {W} AND ((any_value(r + b // {W})) + 1) * {W} + b % {W} - d >= 0)"
)


def _ev(s, d):
    df = wl.ev_type_seq(s, d)
    return df, search.requests(df, P)


def _tile_bounds(s, d):
    df, req = _ev(s, d)
    return tiles.bounds(tiles.probe(req, P), tiles.history(df, P)).select("sensor_id", "t0", "e", "b", "r", "lb_q", "lb_c")


query("tile_history", f"WITH v AS (SELECT * FROM {EV}), {_env_all}, {_tile} SELECT sensor_id, r, list_sum(vals) AS total, list_sum(lo) AS lo, list_sum(hi) AS hi FROM tile")(
    lambda s, d: tiles.history(wl.ev_type_seq(s, d), P).select("sensor_id", "r", *[B._sum(F.col(c)).alias(n) for c, n in (("vals", "total"), ("lo", "lo"), ("hi", "hi"))])
)
query("tile_bounds", f"{_base} SELECT sensor_id, t0, e, b, r, lb_q, lb_c FROM tb")(_tile_bounds)
query("suffix_bounds", f"{_base}, {_sb} SELECT sensor_id, t0, d, t, lb_q, lb_c, greatest(lb_q, lb_c) AS lb_tile FROM sb")(lambda s, d: tiles.suffix_bounds(_tile_bounds(s, d), P))
_chain_map = f"SELECT d, b, ((d - b) // {W}) AS slots, b + ((d - b) // {W} - 1) * {W} AS last_slot FROM (SELECT unnest([{', '.join(map(str, P.lengths))}]) AS d), (SELECT unnest(range(0, {W})) AS b) WHERE d > b AND (d - b) // {W} > 0"
query("chain_map", f"SELECT sensor_id, last AS t0, d::BIGINT AS d, b, slots, last_slot, last - last_slot AS last_end FROM (SELECT sensor_id, max(pos) AS last FROM {EV} GROUP BY 1), ({_chain_map}) WHERE last >= {D - 1}")(
    lambda s, d: tiles.chain_map(_ev(s, d)[1], P)
)


def _alignment(s, d):
    df = wl.li_flag_day(s, d)
    b, r = tiles.owner(F.col("t"), F.col("d"), W)
    rows = series.segments(df, 8).select("sensor_id", "t", F.lit(8).cast("long").alias("d"))
    return rows.select("sensor_id", "t", b.alias("b"), r.alias("r")).withColumn("back", tiles.align_expr(F.col("r"), F.col("b"), F.lit(8), W))


query("alignment", f"SELECT sensor_id, pos AS t, (pos + 8) % {W} AS b, (pos + 8) // {W} - 1 AS r, pos AS back FROM (SELECT *, max(pos) OVER (PARTITION BY sensor_id) AS last FROM {LI}) WHERE pos + 7 <= last")(_alignment)


def _slide(s, d):
    """Tile bounds one step later from those of the step before, on histories that grow."""
    df = wl.ev_type_seq(s, d)
    last = df.groupBy("sensor_id").agg(F.max("pos").alias("last"))
    before = df.join(last, "sensor_id").where("pos < last").drop("last")
    old = tiles.bounds(tiles.probe(search.requests(before, P), P), tiles.history(before, P))
    return tiles.slide(old, search.requests(df, P), tiles.history(df, P), P).select("sensor_id", "t0", "e", "b", "r", "lb_q", "lb_c")


query("slide", f"{_base} SELECT sensor_id, t0, e, b, r, lb_q, lb_c FROM tb")(_slide)

# --- search ------------------------------------------------------------------------------------------

_seg_all = " UNION ALL ".join(f"SELECT sensor_id, {d} AS d, t, seg FROM ({_seg_sql('v', d)}) WHERE len(seg) = {d}" for d in P.lengths)
_cand = f"cand AS (SELECT s.sensor_id, q.t0, s.d, s.t, q.probe[{D} - s.d + 1:{D}] AS q, s.seg AS c FROM ({_seg_all}) s JOIN req q ON s.sensor_id = q.sensor_id AND s.t + s.d - 1 + {H} <= q.t0)"


def _dist(rho: int | str) -> str:
    return f"dist AS (SELECT sensor_id, t0, d, t, {dtw.banded_sql('q', 'c', rho)} AS dist FROM cand)"


_rank = f"nn AS (SELECT sensor_id, t0, d, row_number() OVER (PARTITION BY sensor_id, t0, d ORDER BY dist, t) AS rank, t, dist FROM dist QUALIFY rank <= {K})"
_scan = f"WITH v AS (SELECT * FROM {EV}), {_req}, {_cand}, {_dist(P.rho)}, {_rank}"
_nn = f"{_scan} SELECT sensor_id, t0, d, rank, t, dist FROM nn"


def _knn(strategy: str, engine: str = "arrow", **changes):
    def run(s, d):
        df, req = _ev(s, d)
        return search.suffix_knn(df, req, P.but(**changes), strategy, engine)

    return run


for _name, _f in {
    "knn_index": _knn("index"),
    "knn_scan": _knn("scan"),
    "knn_cascade": _knn("cascade"),
    "knn_direct": _knn("direct"),
    "knn_index_sql": _knn("index", "sql"),
    "knn_direct_sql": _knn("direct", "sql"),
    "knn_scan_sql": _knn("scan", "sql"),
    "knn_bound_q": _knn("index", bound="q"),
    "knn_bound_c": _knn("index", bound="c"),
    "knn_chunked": _knn("index", tiles_per_chunk=16),
}.items():
    query(_name, _nn)(_f)
query("knn_full", f"WITH v AS (SELECT * FROM {EV}), {_req}, {_cand}, {_dist(D)}, {_rank} SELECT sensor_id, t0, d, rank, t, dist FROM nn")(_knn("scan_full"))
query("knn_continuous", _nn)(lambda s, d: (lambda nn: nn.join(nn.groupBy("sensor_id").agg(F.max("t0").alias("t0")), ["sensor_id", "t0"]))(search.continuous(wl.ev_type_seq(s, d), P, 3)))


def _steps_sql(view: str, steps: int) -> str:
    """Neighbours of the last ``steps`` probes of every series of a view: a plain scan."""
    at = f"ends AS (SELECT sensor_id, max(pos) - i AS t0 FROM v, (SELECT unnest(range({steps})) AS i) GROUP BY sensor_id, i)"
    req = f"req AS (SELECT v.sensor_id, ends.t0, list(v.value ORDER BY v.pos) AS probe FROM v JOIN ends ON ends.sensor_id = v.sensor_id AND v.pos > ends.t0 - {D} AND v.pos <= ends.t0 GROUP BY v.sensor_id, ends.t0 HAVING count(*) = {D})"
    return f"WITH v AS (SELECT sensor_id, pos, value FROM {view}), {at}, {req}, {_cand}, {_dist(P.rho)}, {_rank}"


query("knn_continuous_steps", f"{_steps_sql(EV, 5)} SELECT sensor_id, t0, d, rank, t, dist FROM nn")(lambda s, d: search.continuous(wl.ev_type_seq(s, d), P, 5))
query("knn_prefix", f"{_scan}, k AS (SELECT unnest([{', '.join(map(str, P.ks))}]) AS k) SELECT sensor_id, t0, d, rank, t, dist, k FROM nn, k WHERE rank <= k")(lambda s, d: search.prefix(_knn("index")(s, d), P.ks))
query("outcomes", f"{_scan} SELECT nn.sensor_id, t0, d, rank, t, dist, {H} AS h, v.value AS y FROM nn JOIN v ON v.sensor_id = nn.sensor_id AND v.pos = t + d - 1 + {H}")(lambda s, d: search.outcomes(_knn("index")(s, d), wl.ev_type_seq(s, d), P.horizons))


_direct = (
    f"WITH v AS (SELECT * FROM {EV}), {_req}, {_env_all}, renv AS (SELECT *, {B.envelope_sql('probe', P.rho, 'min')} AS pl, {B.envelope_sql('probe', P.rho, 'max')} AS ph FROM req), g AS ("
    + " UNION ALL ".join(f"SELECT sensor_id, {d} AS d, pos AS t, list(value) OVER w AS seg, list(lo) OVER w AS lo, list(hi) OVER w AS hi FROM e WINDOW w AS (PARTITION BY sensor_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {d - 1} FOLLOWING)" for d in P.lengths)
    + f"), j AS (SELECT g.sensor_id, t0, d, t, seg, lo, hi, probe[{D} - d + 1:{D}] AS q, pl[{D} - d + 1:{D}] AS ql, ph[{D} - d + 1:{D}] AS qh FROM g JOIN renv USING (sensor_id) WHERE len(seg) = d AND t + d - 1 + {H} <= t0)"
    + f", lb AS (SELECT sensor_id, t0, d, t, {B.outside_sql('ql', 'qh', 'seg')} AS lb_q, {B.outside_sql('lo', 'hi', 'q')} AS lb_c FROM j)"
)
query("direct_bounds", f"{_direct} SELECT *, greatest(lb_q, lb_c) AS lb_max FROM lb")(lambda s, d: search.direct(*_ev(s, d), P))


def _violations(how: str):
    def run(s, d):
        df, req = _ev(s, d)
        lb = search.direct(df, req, P) if how == "direct" else search.indexed(df, req, P)
        dist = search.all_candidates(df, req, P).select("sensor_id", "t0", "d", "t", dtw.banded(F.col("q"), F.col("seg"), P.rho).alias("dist"))
        return measures.violations(lb, dist, "lb_max" if how == "direct" else "lb_tile").select("d", "n", "violations")

    return run


_eligible = "SELECT d, count(*) AS n, 0 AS violations FROM {0} GROUP BY d"
query("violations_direct", f"WITH v AS (SELECT * FROM {EV}), {_req}, {_cand} " + _eligible.format("cand"))(_violations("direct"))
query("violations_tile", f"{_base}, {_sb} SELECT d, count(*) AS n, 0 AS violations FROM sb WHERE t + d - 1 + {H} <= t0 GROUP BY d")(_violations("tile"))


def _tau(mode: str):
    def run(s, d):
        df, req = _ev(s, d)
        lb = search.bounded(df, req, P, "direct")
        return search.threshold_by_bound(lb, lb.drop("lb"), P, mode=mode)

    return run


_first = f", k AS (SELECT *, row_number() OVER (PARTITION BY sensor_id, t0, d ORDER BY greatest(lb_q, lb_c), t) AS rank FROM lb QUALIFY rank <= {K}), m AS (SELECT k.*, {dtw.banded_sql('j.q', 'j.seg', P.rho)} AS dist FROM k JOIN j USING (sensor_id, t0, d, t))"
query("threshold_safe", f"{_direct}{_first} SELECT sensor_id, t0, d, max(dist) AS tau FROM m GROUP BY 1, 2, 3")(_tau("safe"))
query("threshold_literal", f"{_direct}{_first} SELECT sensor_id, t0, d, max_by(dist, rank) AS tau FROM m GROUP BY 1, 2, 3")(_tau("kth_bound_literal"))


def _before(s, d):
    """The neighbours one step earlier and the candidates now."""
    df, req = _ev(s, d)
    last = df.groupBy("sensor_id").agg(F.max("pos").alias("last"))
    old = df.join(last, "sensor_id").where("pos < last").drop("last")
    return df, req, search.suffix_knn(old, search.requests(old, P), P)


def _carry(mode: str, shift: int = 0):
    def run(s, d):
        df, req, nn = _before(s, d)
        return search.threshold_by_carry(nn, search.all_candidates(df, req, P), P, shift, mode)

    return run


_old_req = f"old_req AS (SELECT sensor_id, last - 1 AS t0, list(value ORDER BY pos) AS probe FROM (SELECT *, max(pos) OVER (PARTITION BY sensor_id) AS last FROM v) WHERE pos > last - 1 - {D} AND pos < last GROUP BY sensor_id, last HAVING count(*) = {D})"
_old = f"old_cand AS (SELECT s.sensor_id, q.t0, s.d, s.t, q.probe[{D} - s.d + 1:{D}] AS q, s.seg AS c FROM ({_seg_all}) s JOIN old_req q ON s.sensor_id = q.sensor_id AND s.t + s.d - 1 + {H} <= q.t0), old_dist AS (SELECT sensor_id, d, t, {dtw.banded_sql('q', 'c', P.rho)} AS dist FROM old_cand), old_nn AS (SELECT *, row_number() OVER (PARTITION BY sensor_id, d ORDER BY dist, t) AS rank FROM old_dist QUALIFY rank <= {K})"
for _name, _mode, _shift, _agg in (("threshold_carry", "safe", 0, "max(dist)"), ("threshold_carry_shift", "safe", 1, "max(dist)"), ("threshold_carry_literal", "carry_literal", 0, "max_by(dist, rank)")):
    query(
        _name,
        f"WITH v AS (SELECT * FROM {EV}), {_req}, {_cand}, {_old_req}, {_old}, m AS (SELECT cand.sensor_id, cand.t0, cand.d, o.rank, {dtw.banded_sql('cand.q', 'cand.c', P.rho)} AS dist FROM cand JOIN old_nn o ON o.sensor_id = cand.sensor_id AND o.d = cand.d AND o.t + {_shift} = cand.t) SELECT sensor_id, t0, d, {_agg} AS tau FROM m GROUP BY 1, 2, 3 HAVING count(*) >= {K}",
    )(_carry(_mode, _shift))

_surv = " UNION ALL ".join(
    f"SELECT '{kind}' AS bound, sum(n) AS survivors, sum(c) AS candidates, count(*) AS queries FROM (SELECT a.sensor_id, a.t0, a.d, count(*) FILTER (WHERE x <= tau) AS n, count(*) AS c FROM (SELECT *, {col} AS x FROM full_lb) a JOIN (SELECT sensor_id, t0, d, max(dist) AS tau FROM (SELECT *, row_number() OVER (PARTITION BY sensor_id, t0, d ORDER BY {col}, t) AS rank FROM full_lb QUALIFY rank <= {K}) GROUP BY 1, 2, 3) USING (sensor_id, t0, d) GROUP BY 1, 2, 3)"
    for kind, col in (("q", "lb_q"), ("c", "lb_c"), ("max", "greatest(lb_q, lb_c)"))
)
query("survivor_counts", f"{_base}, {_sb}, {_cand}, {_dist(P.rho)}, full_lb AS (SELECT dist.sensor_id, dist.t0, dist.d, dist.t, dist.dist, coalesce(lb_q, 0) AS lb_q, coalesce(lb_c, 0) AS lb_c FROM dist LEFT JOIN sb USING (sensor_id, t0, d, t)) {_surv}")(lambda s, d: search.survivors(*_ev(s, d), P))


def _recall(mode: str):
    def run(s, d):
        return measures.recall(_knn("index", "sql", threshold=mode)(s, d), _knn("scan")(s, d)).select("d", F.col("n"), r6("recall").alias("recall"))

    return run


query("recall_literal")(_recall("kth_bound_literal"))
query("recall_safe", f"{_scan} SELECT d, count(*) AS n, 1.0::DOUBLE AS recall FROM nn GROUP BY d")(_recall("bound"))

# --- prediction and mixing ------------------------------------------------------------------------------

_cells = f"{_scan}, o AS (SELECT nn.*, v.value AS y FROM nn JOIN v ON v.sensor_id = nn.sensor_id AND v.pos = t + d - 1 + {H}), k AS (SELECT unnest([{', '.join(map(str, P.ks))}]) AS k), cells AS (SELECT sensor_id, t0, {H} AS h, k, d, avg(y) AS mu, greatest(var_pop(y), {P.var_floor}) AS var, count(*) AS n FROM o, k WHERE rank <= k GROUP BY ALL)"


def _mean_cells(s, d):
    df, _ = _ev(s, d)
    return predict.mean_cell(search.outcomes(_knn("index")(s, d), df, P.horizons), P)


def _rounded(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.round(c, 4) for c in ("mu", "var") if c in df.columns})


query("mean_cell", f"{_cells} SELECT sensor_id, t0, h, k, d, round(mu, 4) AS mu, round(var, 4) AS var, n FROM cells")(lambda s, d: _rounded(_mean_cells(s, d)))
_cells_of = f"SELECT sensor_id, k, d FROM (SELECT sensor_id, count(*) AS n FROM {wl.SQL['ev_user_seq']} GROUP BY 1), (SELECT unnest([{', '.join(map(str, P.ks))}]) AS k), (SELECT unnest([{', '.join(map(str, P.lengths))}]) AS d) WHERE n - d - {H} + 1 >= k"
query("grid", f"SELECT sensor_id, k, d, 1.0::DOUBLE / count(*) OVER (PARTITION BY sensor_id) AS w FROM ({_cells_of})")(lambda s, d: predict.grid(wl.ev_user_seq(s, d), P))
query("combine_mixture", f"{_cells} SELECT sensor_id, t0, h, round(sum(k * mu) / sum(k), 4) AS mu, round(sum(k * (var + mu * mu)) / sum(k) - pow(sum(k * mu) / sum(k), 2), 2) AS var, max(n) AS n_neighbours FROM cells GROUP BY 1, 2, 3")(
    lambda s, d: predict.combine(_mean_cells(s, d), "mixture", F.col("k").cast("double")).withColumns({"mu": F.round("mu", 4), "var": F.round("var", 2)})
)
query("combine_linear", f"{_cells} SELECT sensor_id, t0, h, round(sum(k * mu) / sum(k), 4) AS mu, round(sum(k * k * var) / pow(sum(k), 2), 4) AS var, max(n) AS n_neighbours FROM cells GROUP BY 1, 2, 3")(lambda s, d: _rounded(predict.combine(_mean_cells(s, d), "linear", F.col("k").cast("double"))))
query("forecast_mean_fixed", f"{_cells} SELECT sensor_id, t0, h, round(avg(mu), 4) AS mu, round(avg(var + mu * mu) - pow(avg(mu), 2), 2) AS var, max(n) AS n_neighbours FROM cells GROUP BY 1, 2, 3")(lambda s, d: predict.forecast(*_ev(s, d), P, "mean").withColumns({"mu": F.round("mu", 4), "var": F.round("var", 2)}))
query("forecast_single", f"{_cells} SELECT sensor_id, t0, h, round(mu, 4) AS mu, round(var, 4) AS var, n AS n_neighbours FROM cells WHERE k = {K} AND d = 16")(
    lambda s, d: _rounded(predict.combine(_mean_cells(s, d).where((F.col("k") == K) & (F.col("d") == 16)), "linear"))
)
query("lazy_knn_weighted", f"{_scan}, o AS (SELECT nn.*, v.value AS y FROM nn JOIN v ON v.sensor_id = nn.sensor_id AND v.pos = t + d - 1 + {H}) SELECT sensor_id, t0, d, round(sum(y / (dist + 1e-9)) / sum(1 / (dist + 1e-9)), 4) AS mu, round(var_pop(y), 4) AS var FROM o GROUP BY 1, 2, 3")(
    lambda s, d: search.outcomes(_knn("index")(s, d), wl.ev_type_seq(s, d), P.horizons).groupBy("sensor_id", "t0", "d").agg(F.round(F.sum(F.col("y") / (F.col("dist") + 1e-9)) / F.sum(1 / (F.col("dist") + 1e-9)), 4).alias("mu"), F.round(F.var_pop("y"), 4).alias("var"))
)
# a fixed, known parameter set and two neighbours: the inverse in closed form
_theta = (0.5, 1.0, -0.7)


def _gp_pair(s, d):
    """GP of two neighbours with fixed parameters, on normalised daily series: the closed-form inverse."""
    import math

    df = series.znorm(wl.li_flag_day(s, d)).select("sensor_id", "pos", "value")
    g = series.pairs(df, 4, 1)
    w = Window.partitionBy("sensor_id").orderBy("t")
    x = g.select("sensor_id", "t", F.col("seg").alias("x0"), F.lag("seg", 5).over(w).alias("x1"), F.lag("y", 5).over(w).alias("y1"), F.lag("seg", 9).over(w).alias("x2"), F.lag("y", 9).over(w).alias("y2")).where("x2 is not null")
    amp, length, noise = (math.exp(2 * v) for v in _theta)
    k = lambda a, b: F.lit(amp) * F.exp(-0.5 * B.sq_euclid(F.col(a), F.col(b)) / length)
    x = x.select("sensor_id", "t", "y1", "y2", k("x1", "x2").alias("k12"), k("x0", "x1").alias("k1"), k("x0", "x2").alias("k2"))
    c = amp + noise
    det = F.lit(c * c) - F.col("k12") * F.col("k12")
    mu = (F.col("k1") * (c * F.col("y1") - F.col("k12") * F.col("y2")) + F.col("k2") * (c * F.col("y2") - F.col("k12") * F.col("y1"))) / det
    var = F.lit(c) - (c * F.col("k1") * F.col("k1") - 2 * F.col("k12") * F.col("k1") * F.col("k2") + c * F.col("k2") * F.col("k2")) / det
    return x.select("sensor_id", "t", F.round(mu, 5).alias("mu"), F.round(var, 5).alias("var"))


def _gp_pair_kernel(s, d):
    """The kernel's conditional mean and variance for the same pairs, parameters and query points."""
    import numpy as np
    import pandas as pd

    from nearcast.functions import gp

    df = series.znorm(wl.li_flag_day(s, d)).select("sensor_id", "pos", "value")
    g = series.pairs(df, 4, 1)
    w = Window.partitionBy("sensor_id").orderBy("t")
    x = g.select("sensor_id", "t", F.col("seg").alias("x0"), F.lag("seg", 5).over(w).alias("x1"), F.lag("y", 5).over(w).alias("y1"), F.lag("seg", 9).over(w).alias("x2"), F.lag("y", 9).over(w).alias("y2")).where("x2 is not null")

    def run(it):
        for pdf in it:
            out = []
            for r in pdf.itertuples():
                xs, q = np.stack([r.x1, r.x2]), np.array(r.x0)
                out.append(gp.condition(np.array(_theta), gp.squared_distances(xs, xs), gp.squared_distances(q[None], xs)[0], np.array([r.y1, r.y2])))
            yield pd.DataFrame({"sensor_id": pdf.sensor_id, "t": pdf.t, "mu": [round(m, 5) for m, _ in out], "var": [round(v, 5) for _, v in out]})

    return x.mapInPandas(run, "sensor_id string, t long, mu double, var double")


_amp, _len, _noi = "exp(2 * 0.5::DOUBLE)", "exp(2 * 1.0::DOUBLE)", "exp(2 * -0.7::DOUBLE)"
_sq = lambda a, b: f"list_sum(list_transform(range(1, 5), lambda i: pow({a}[i] - {b}[i], 2)))"
_gp_sql = (
    f"WITH z AS (SELECT sensor_id, pos, (value - avg(value) OVER w) / stddev_pop(value) OVER w AS value FROM {LI} WINDOW w AS (PARTITION BY sensor_id)), "
    f"g AS (SELECT * FROM ({_seg_sql('z', 4, ', lead(value, 4) OVER (PARTITION BY sensor_id ORDER BY pos) AS y')}) WHERE len(seg) = 4 AND y IS NOT NULL), "
    "x AS (SELECT sensor_id, t, seg AS x0, lag(seg, 5) OVER w AS x1, lag(y, 5) OVER w AS y1, lag(seg, 9) OVER w AS x2, lag(y, 9) OVER w AS y2 FROM g WINDOW w AS (PARTITION BY sensor_id ORDER BY t)), "
    f"k AS (SELECT sensor_id, t, y1, y2, {_amp} + {_noi} AS c, {_amp} * exp(-0.5 * {_sq('x1', 'x2')} / {_len}) AS k12, {_amp} * exp(-0.5 * {_sq('x0', 'x1')} / {_len}) AS k1, {_amp} * exp(-0.5 * {_sq('x0', 'x2')} / {_len}) AS k2 FROM x WHERE x2 IS NOT NULL) "
    "SELECT sensor_id, t, round((k1 * (c * y1 - k12 * y2) + k2 * (c * y2 - k12 * y1)) / (c * c - k12 * k12), 5) AS mu, round(c - (c * k1 * k1 - 2 * k12 * k1 * k2 + c * k2 * k2) / (c * c - k12 * k12), 5) AS var FROM k"
)
query("gp_pair", _gp_sql)(_gp_pair)
query("gp_pair_kernel", _gp_sql)(_gp_pair_kernel)
query("gp_cell")(lambda s, d: predict.gp_cell(predict.packed(_knn("index")(s, d), wl.ev_type_seq(s, d), _ev(s, d)[1], P), P))
query("loglik", f"SELECT sensor_id, pos, round(-0.5 * ln(2 * pi() * 2500) - pow(value - 500, 2) / 5000, 6) AS ll FROM {LI}")(lambda s, d: wl.li_flag_day(s, d).select("sensor_id", "pos", r6(predict.loglik(F.col("value"), F.lit(500.0), F.lit(2500.0))).alias("ll")))


def _lag_cells(s, d):
    """Three cells that repeat the value 1, 2 or 7 days ago: (sensor_id, pos, ll of each)."""
    df = wl.li_flag_day(s, d)
    cols = [predict.loglik(F.col("value"), F.lag("value", k).over(series.by_pos()), F.lit(40_000.0)).alias(f"l{k}") for k in (1, 2, 7)]
    return df.select("sensor_id", "pos", *cols).where("l7 is not null")


def _reweigh(s, d):
    """Weights after every step by the sequential state machine, without naps."""
    import numpy as np
    import pyarrow as pa

    from nearcast.functions import mixing

    def run(t: pa.Table) -> pa.Table:
        order = np.argsort(t["pos"].to_numpy())
        ll = np.stack([t[c].to_numpy() for c in ("l1", "l2", "l7")], 1)[order]
        g, out = mixing.Grid(3), []
        for row in ll:
            g.reweigh(row)
            out.append(g.w)
        w = np.round(np.array(out), 6)
        return pa.table({"sensor_id": t["sensor_id"].take(pa.array(order)), "pos": t["pos"].take(pa.array(order)), "w1": w[:, 0], "w2": w[:, 1], "w7": w[:, 2]})

    return _lag_cells(s, d).groupBy("sensor_id").applyInArrow(run, "sensor_id string, pos long, w1 double, w2 double, w7 double")


_ll = lambda k: f"-pow(value - lag(value, {k}) OVER w, 2) / 80000"
query(
    "reweigh",
    # a weight is the mean of all earlier shares, each half as heavy as the next: 60 steps hold all of a double
    f"WITH l AS (SELECT sensor_id, pos, {_ll(1)} AS l1, {_ll(2)} AS l2, {_ll(7)} AS l7 FROM {LI} WINDOW w AS (PARTITION BY sensor_id ORDER BY pos)), m AS (SELECT *, greatest(l1, l2, l7) AS m FROM l WHERE l7 IS NOT NULL), "
    "p AS (SELECT sensor_id, pos, exp(l1 - m) / (exp(l1 - m) + exp(l2 - m) + exp(l7 - m)) AS p1, exp(l2 - m) / (exp(l1 - m) + exp(l2 - m) + exp(l7 - m)) AS p2, exp(l7 - m) / (exp(l1 - m) + exp(l2 - m) + exp(l7 - m)) AS p7 FROM m), "
    "s AS (SELECT sensor_id, pos, p1, p2, p7, row_number() OVER (PARTITION BY sensor_id ORDER BY pos) AS n FROM p) "
    "SELECT a.sensor_id, a.pos, " + ", ".join(f"round(sum(b.p{k} * pow(0.5::DOUBLE, a.n - b.n + 1)) + pow(0.5::DOUBLE, any_value(a.n)) / 3, 6) AS w{k}" for k in (1, 2, 7)) + " FROM s a JOIN s b ON a.sensor_id = b.sensor_id AND b.n <= a.n AND b.n > a.n - 60 GROUP BY a.sensor_id, a.pos",
)(_reweigh)


_back = range(1, 26)


def _recovery(s, d):
    """Weights at which cells come back: those whose share of the likelihood rises to eta or more at a step.

    The cells repeat the value of the last 1, 2, ... days; the first 4, 9 or all 25 are one grid.
    """
    import pyarrow as pa

    from nearcast.functions import mixing

    def run(it):
        for batch in it:
            w = [mixing.recovery(0.5 / m, k) for m, k in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
            normalised = [x / (1 + k * x) for x, k in zip(w, batch.column(3).to_pylist(), strict=True)]
            cols = [*batch.columns, *(pa.array([round(x, 9) for x in c], pa.float64()) for c in (w, normalised))]
            yield pa.RecordBatch.from_arrays(cols, names=["sensor_id", "pos", "cells", "kappa", "w", "normalised"])

    df = wl.li_flag_day(s, d)
    ll = F.array(*[predict.loglik(F.col("value"), F.lag("value", k).over(series.by_pos()), F.lit(2_500.0)) for k in _back])
    rows = df.select("sensor_id", "pos", ll.alias("ll"), F.lag("value", _back[-1]).over(series.by_pos()).alias("oldest")).where("oldest is not null")
    rows = rows.select("sensor_id", "pos", "ll", F.explode(F.array(*[F.lit(m).cast("long") for m in (4, 9, 25)])).alias("cells"))
    rows = rows.withColumn("ll", F.slice("ll", F.lit(1), F.col("cells").cast("int")))
    rows = rows.withColumn("top", F.array_max("ll")).withColumn("p", F.transform("ll", lambda x: F.exp(x - F.col("top"))))
    rows = rows.withColumn("total", F.aggregate("p", F.lit(0.0), lambda a, x: a + x)).withColumn("up", F.transform("p", lambda x: x >= F.lit(0.5) / F.col("cells") * F.col("total")))
    was = F.lag("up").over(Window.partitionBy("sensor_id", "cells").orderBy("pos"))
    rows = rows.select("sensor_id", "pos", "cells", "up", was.alias("was")).where("was is not null")
    kappa = F.size(F.filter(F.zip_with("up", "was", lambda a, b: a & ~b), lambda x: x)).cast("long").alias("kappa")
    return rows.select("sensor_id", "pos", "cells", kappa).where("kappa > 0").mapInArrow(run, "sensor_id string, pos long, cells long, kappa long, w double, normalised double")


query(
    "recovery_weight",
    f"WITH l AS (SELECT sensor_id, pos, [{', '.join(f'-pow(value - lag(value, {k}) OVER w, 2) / 5000' for k in _back)}] AS l, lag(value, {_back[-1]}) OVER w AS oldest FROM {LI} WINDOW w AS (PARTITION BY sensor_id ORDER BY pos)), "
    "g AS (SELECT sensor_id, pos, m, l[1:m] AS l FROM l, (SELECT unnest([4, 9, 25]) AS m) WHERE oldest IS NOT NULL), "
    "p AS (SELECT sensor_id, pos, m, list_transform(l, lambda x: exp(x - list_max(l))) AS p FROM g), "
    "u AS (SELECT sensor_id, pos, m, list_transform(p, lambda x: x >= 0.5::DOUBLE / m * list_sum(p)) AS up FROM p), "
    "b AS (SELECT *, lag(up) OVER (PARTITION BY sensor_id, m ORDER BY pos) AS was FROM u), "
    "k AS (SELECT sensor_id, pos, m, len(list_filter(range(1, m + 1), lambda i: up[i] AND NOT was[i])) AS k FROM b WHERE was IS NOT NULL) "
    "SELECT sensor_id, pos, m::BIGINT AS cells, k::BIGINT AS kappa, round(0.5::DOUBLE / m / (1 - k * 0.5::DOUBLE / m), 9) AS w, round(0.5::DOUBLE / m, 9) AS normalised FROM k WHERE k > 0",
)(_recovery)

_z = lambda s, d: series.znorm(wl.ev_type_seq(s, d)).select("sensor_id", "pos", "value")
for _cell in ("mean", "gp"):
    for _variant in ("adaptive", "fixed", "single"):
        query(f"replay_{_cell}_{_variant}")(lambda s, d, c=_cell, v=_variant: predict.with_truth(predict.replay(_z(s, d), P, 10, c, v), _z(s, d)).withColumns({"mu": F.round("mu", 5), "var": F.round("var", 5), "y": F.round("y", 5)}))

_zview = f"(SELECT sensor_id, pos, (value - avg(value) OVER w) / stddev_pop(value) OVER w AS value FROM {EV} WINDOW w AS (PARTITION BY sensor_id))"
_zcells = f"{_steps_sql(_zview, 10)}, o AS (SELECT nn.*, v.value AS y FROM nn JOIN v ON v.sensor_id = nn.sensor_id AND v.pos = t + d - 1 + {H}), k AS (SELECT unnest([{', '.join(map(str, P.ks))}]) AS k), cells AS (SELECT sensor_id, t0, {H} AS h, k, d, avg(y) AS mu, greatest(var_pop(y), {P.var_floor}) AS var, count(*) AS n FROM o, k WHERE rank <= k GROUP BY ALL)"
_ztruth = f"SELECT f.sensor_id, f.t0, f.h, round(f.mu, 5) AS mu, round(f.var, 5) AS var, f.n_neighbours, round(v.value, 5) AS y FROM f JOIN v ON v.sensor_id = f.sensor_id AND v.pos = f.t0 + f.h"
ORACLE["replay_mean_fixed"] = f"{_zcells}, f AS (SELECT sensor_id, t0, h, avg(mu) AS mu, avg(var + mu * mu) - pow(avg(mu), 2) AS var, max(n) AS n_neighbours FROM cells GROUP BY 1, 2, 3) {_ztruth}"
ORACLE["replay_mean_single"] = f"{_zcells}, f AS (SELECT sensor_id, t0, h, mu, var, n AS n_neighbours FROM cells WHERE k = {K} AND d = 16) {_ztruth}"
query("naps")(lambda s, d: predict.naps(_z(s, d), P.but(eta_share=0.9), 60))
query("forecast_gp")(lambda s, d: predict.forecast(_z(s, d), search.requests(_z(s, d), P), P, "gp"))

# --- rivals and measures -----------------------------------------------------------------------------------

for _name in ("projected_gp", "inducing_gp", "lowrank_svr", "sgd_svr", "sgd_robust", "online_svr", "online_robust", "lazy_knn", "seasonal_full", "seasonal_tail"):
    query(f"baseline_{_name}")(lambda s, d, n=_name: rival(_z(s, d), n, (1,), 5, 24).select("sensor_id", "t0", "h", "mu", "var"))
query("persistence", f"SELECT sensor_id, pos AS t0, 1 AS h, value AS mu, lead(value) OVER w AS y FROM {LI} WINDOW w AS (PARTITION BY sensor_id ORDER BY pos) QUALIFY y IS NOT NULL")(lambda s, d: naive(wl.li_flag_day(s, d), "persistence"))
query("seasonal_naive", f"SELECT sensor_id, pos AS t0, 1 AS h, lag(value, 6) OVER w AS mu, lead(value) OVER w AS y FROM {LI} WINDOW w AS (PARTITION BY sensor_id ORDER BY pos) QUALIFY y IS NOT NULL AND mu IS NOT NULL")(lambda s, d: naive(wl.li_flag_day(s, d), "seasonal_naive", 1, 7))
query("global_mean", f"SELECT sensor_id, pos AS t0, 1 AS h, round(avg(value) OVER (PARTITION BY sensor_id ORDER BY pos), 6) AS mu, lead(value) OVER (PARTITION BY sensor_id ORDER BY pos) AS y FROM {LI} QUALIFY y IS NOT NULL")(lambda s, d: naive(wl.li_flag_day(s, d), "global_mean").withColumn("mu", r6("mu")))

_f = f"WITH f AS (SELECT sensor_id, pos AS t0, 1 AS h, value AS mu, 40000.0 AS var, lead(value) OVER (PARTITION BY sensor_id ORDER BY pos) AS y FROM {LI})"
_naive = lambda s, d: naive(wl.li_flag_day(s, d), "persistence").withColumn("var", F.lit(40_000.0))
query("mae", f"{_f} SELECT sensor_id, h, round(avg(abs(mu - y)), 6) AS mae, count(*) AS n FROM f WHERE y IS NOT NULL GROUP BY 1, 2")(lambda s, d: measures.mae(_naive(s, d), "sensor_id", "h").withColumn("mae", r6("mae")))
query("mnlpd", f"{_f} SELECT sensor_id, h, round(avg(0.5 * ln(2 * pi() * var) + pow(y - mu, 2) / (2 * var)), 6) AS mnlpd, count(*) AS n FROM f WHERE y IS NOT NULL GROUP BY 1, 2")(lambda s, d: measures.mnlpd(_naive(s, d), "sensor_id", "h").withColumn("mnlpd", r6("mnlpd")))
query("coverage", f"{_f} SELECT h, " + ", ".join(f"round(avg(CASE WHEN abs(y - mu) <= {q} * sqrt(var) THEN 1.0 ELSE 0 END), 6) AS coverage{n}" for n, q in measures.QUANTILES.items()) + " FROM f WHERE y IS NOT NULL GROUP BY h")(
    lambda s, d: (lambda x: x.select("h", *[r6(c).alias(c) for c in x.columns if c != "h"]))(measures.coverage(_naive(s, d)))
)
_n = "floor(avg(n))"
_bytes = f"(8 * {_n} + {16 * (PAPER.longest - PAPER.omega + 1)} * floor({_n} / {PAPER.omega}) + 8 * {_n} * {len(PAPER.lengths)})"
query("capacity", f"SELECT count(*) AS sensors, sum(n)::BIGINT AS points, {_bytes}::BIGINT AS bytes_per_sensor, floor({6 << 30} / {_bytes})::BIGINT AS capacity FROM (SELECT sensor_id, count(*) AS n FROM {LI} GROUP BY 1)")(lambda s, d: measures.capacity(wl.li_flag_day(s, d), PAPER, 6 << 30))

# --- experiment workloads -----------------------------------------------------------------------------------

_far = PAPER.but(horizons=(1, 5, 10, 15, 20, 25, 30))
query("w1_search_time")(lambda s, d: wl.search_time(s, wl.li_flag_day(s, d), PAPER))
query("w2_filter_power")(lambda s, d: wl.filter_power(wl.li_flag_day(s, d)))
query("w3_bound_cost")(lambda s, d: wl.bound_cost(s, wl.li_flag_day(s, d), PAPER, 5))
query(
    "w3_direct_point_ops",
    f"WITH n AS (SELECT sensor_id, count(*) AS n FROM {LI} GROUP BY 1) SELECT sensor_id, sum(2 * d * (t0 - d + 2))::BIGINT AS point_ops FROM n, (SELECT unnest([{', '.join(map(str, PAPER.lengths))}]) AS d), (SELECT unnest(range(1, 5)) AS i) s, LATERAL (SELECT n - i AS t0) GROUP BY 1",
)(lambda s, d: wl.bound_cost(s, wl.li_flag_day(s, d), PAPER, 5).where("way = 'direct'").select("sensor_id", "point_ops"))
query("w4_accuracy_offline")(lambda s, d: wl.accuracy(series.planted(wl.li_flag_day(s, d), 7, 40, 5), _far, wl.OFFLINE, 200))
query("w5_accuracy_online")(lambda s, d: wl.accuracy(series.planted(wl.li_flag_day(s, d), 7, 40, 5), _far, wl.ONLINE, 200))
query("w6_ablation")(lambda s, d: wl.ablation(series.planted(wl.li_flag_day(s, d), 7, 40, 0, 2_450), PAPER, 200, ("mean", "gp")))
query("w7_running_time")(lambda s, d: wl.running_time(s, wl.li_flag_day(s, d), PAPER, wl.OFFLINE + wl.ONLINE, 200))
query("w8_scalability")(lambda s, d: wl.scalability(s, wl.li_flag_day(s, d), PAPER, (1, 4, 40)))
query("w9_active_points")(lambda s, d: wl.active_points(series.planted(wl.li_flag_day(s, d), 7, 40, 5), (8, 16, 32, 64, 128), 1, 200))
query("w10_drifting")(lambda s, d: wl.ablation(series.planted(wl.li_flag_day(s, d), 7, 40, 30, 2_400), PAPER, 100, ("mean",)))

for _name, (_f, _sql) in relational.QUERIES.items():
    query(_name, _sql)(_f)
