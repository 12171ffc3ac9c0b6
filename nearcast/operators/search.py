"""Suffix k-nearest-neighbour search under banded warping.

``suffix_knn`` answers requests (sensor_id, t0, probe) with the k nearest eligible segments for
every probe length. Strategies: ``index`` (two-level bounds), ``direct`` (bounds without tiles),
``scan`` and ``scan_full`` (every segment measured), ``cascade`` (one candidate at a time). All
but ``scan_full`` give the same answer. Engines: ``sql`` (relational, readable, for small series)
and ``arrow`` (kernels over chunks, partial top-k per chunk, one shuffle of k rows a chunk).

A segment is eligible if its outcome at the largest horizon is known: t + d - 1 + h <= t0.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from nearcast.functions import bounds as B
from nearcast.functions import dtw, kernels
from nearcast.operators import series, tiles
from nearcast.params import Params

NEIGHBOURS = "sensor_id string, t0 long, d int, rank int, t long, dist double"
#: Largest total of probe values that is broadcast; beyond it requests are joined by a shuffle.
BROADCAST_VALUES = 8_000_000


def requests(df: DataFrame, p: Params, back: int = 0, at: int | None = None) -> DataFrame:
    """(sensor_id, t0, probe): the long probe that ends ``back`` ticks before each series' end, or at ``at``.

    Sensors with less than the longest length have none.
    """
    last = df.groupBy("sensor_id").agg(F.max("pos").alias("last"))
    t0 = F.col("last") - back if at is None else F.lit(at).cast("long")
    near = df.join(last.select("sensor_id", t0.alias("t0")), "sensor_id").where((F.col("pos") <= F.col("t0")) & (F.col("pos") > F.col("t0") - p.longest))
    packed = near.groupBy("sensor_id", "t0").agg(F.sort_array(F.collect_list(F.struct("pos", "value"))).alias("v"))
    return packed.where(F.size("v") == p.longest).select("sensor_id", "t0", F.transform("v", lambda x: x["value"]).alias("probe"))


def random_requests(df: DataFrame, p: Params, seed: int = 0) -> DataFrame:
    """One probe a sensor, at an end that its seeded hash picks among those with enough before."""
    last = df.groupBy("sensor_id").agg(F.max("pos").alias("last"))
    room = F.greatest(F.col("last") - 2 * p.longest - p.h + 1, F.lit(1))
    picked = last.select("sensor_id", F.least(F.col("last"), 2 * p.longest + p.h - 1 + F.pmod(F.xxhash64("sensor_id", F.lit(seed)), room)).alias("t0"))
    near = df.join(picked, "sensor_id").where((F.col("pos") <= F.col("t0")) & (F.col("pos") > F.col("t0") - p.longest))
    packed = near.groupBy("sensor_id", "t0").agg(F.sort_array(F.collect_list(F.struct("pos", "value"))).alias("v"))
    return packed.where(F.size("v") == p.longest).select("sensor_id", "t0", F.transform("v", lambda x: x["value"]).alias("probe"))


def _suffix(d: int) -> Column:
    return F.slice("probe", F.size("probe") - d + 1, F.lit(d))


def candidates(df: DataFrame, req: DataFrame, p: Params, d: int) -> DataFrame:
    """(sensor_id, t0, d, t, q, seg) of every eligible segment of one length."""
    q = req.select("sensor_id", "t0", _suffix(d).alias("q"))
    both = series.segments(df, d).join(q, "sensor_id").where(F.col("t") + (d - 1 + p.h) <= F.col("t0"))
    if p.exclude_overlap:
        both = both.where(F.col("t") + d <= F.col("t0") - d + 1)
    return both.select("sensor_id", "t0", F.lit(d).alias("d"), "t", "q", "seg")


def all_candidates(df: DataFrame, req: DataFrame, p: Params) -> DataFrame:
    out = candidates(df, req, p, p.lengths[0])
    for d in p.lengths[1:]:
        out = out.unionByName(candidates(df, req, p, d))
    return out


def direct(df: DataFrame, req: DataFrame, p: Params) -> DataFrame:
    """(sensor_id, t0, d, t, lb_q, lb_c, lb_max) of every eligible segment, without tiles.

    Envelopes are those of the whole probe and of the whole history.
    """
    e = B.envelope(df, p.rho)
    plo, phi = B.envelope_arrays(F.col("probe"), p.rho)
    r = req.select("sensor_id", "t0", "probe", plo.alias("plo"), phi.alias("phi"))
    out = None
    for d in p.lengths:
        w = series.by_pos().rowsBetween(0, d - 1)
        seg = e.select("sensor_id", F.col("pos").alias("t"), *[F.collect_list(c).over(w).alias(n) for c, n in (("value", "seg"), ("lo", "slo"), ("hi", "shi"))]).where(F.size("seg") == d)
        both = seg.join(r, "sensor_id").where(F.col("t") + (d - 1 + p.h) <= F.col("t0"))
        tail = lambda x, d=d: F.slice(x, F.size(x) - d + 1, F.lit(d))
        part = both.select("sensor_id", "t0", F.lit(d).alias("d"), "t", B.outside(tail("plo"), tail("phi"), F.col("seg")).alias("lb_q"), B.outside(F.col("slo"), F.col("shi"), tail("probe")).alias("lb_c"))
        out = part if out is None else out.unionByName(part)
    return out.withColumn("lb_max", F.greatest("lb_q", "lb_c"))


def indexed(df: DataFrame, req: DataFrame, p: Params) -> DataFrame:
    """(sensor_id, t0, d, t, lb_q, lb_c, lb_tile) of eligible segments by the two-level table."""
    tb = tiles.bounds(tiles.probe(req, p), tiles.history(df, p))
    return tiles.suffix_bounds(tb, p).where(F.col("t") + F.col("d") - 1 + p.h <= F.col("t0"))


def select(dists: DataFrame, k: int, of: str = "dist") -> DataFrame:
    """The k smallest per request and length, ties by position."""
    w = Window.partitionBy("sensor_id", "t0", "d").orderBy(of, "t")
    return dists.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def threshold_by_bound(lb: DataFrame, cand: DataFrame, p: Params, lb_column: str = "lb", mode: str = "safe") -> DataFrame:
    """(sensor_id, t0, d, tau): largest distance of the k candidates with the smallest bounds.

    ``kth_bound_literal`` takes the distance of the k-th of them alone, which may be too small.
    """
    first = select(lb.select("sensor_id", "t0", "d", "t", F.col(lb_column).alias("lb")), p.k, "lb")
    measured = first.join(cand, ["sensor_id", "t0", "d", "t"]).select("sensor_id", "t0", "d", "rank", dtw.banded(F.col("q"), F.col("seg"), p.rho).alias("dist"))
    per = measured.groupBy("sensor_id", "t0", "d")
    if mode == "kth_bound_literal":
        return per.agg(F.max_by("dist", "rank").alias("tau"))
    return per.agg(F.max("dist").alias("tau"))


def threshold_by_carry(previous: DataFrame, cand: DataFrame, p: Params, shift: int = 0, mode: str = "safe") -> DataFrame:
    """(sensor_id, t0, d, tau) from an earlier step's neighbours, measured against the new probe.

    With ``shift`` their followers are measured. Fewer than k old neighbours give no threshold.
    """
    old = previous.where(F.col("rank") <= p.k).select("sensor_id", "d", (F.col("t") + shift).alias("t"), "rank")
    measured = cand.join(old, ["sensor_id", "d", "t"]).select("sensor_id", "t0", "d", "rank", dtw.banded(F.col("q"), F.col("seg"), p.rho).alias("dist"))
    per = measured.groupBy("sensor_id", "t0", "d").agg(F.max("dist").alias("safe"), F.max_by("dist", "rank").alias("literal"), F.count(F.lit(1)).alias("n"))
    return per.where(F.col("n") >= p.k).select("sensor_id", "t0", "d", F.col("literal" if mode == "carry_literal" else "safe").alias("tau"))


def filtered(lb: DataFrame, tau: DataFrame, lb_column: str = "lb") -> DataFrame:
    """Candidates whose bound does not exceed the threshold; without a threshold all stay."""
    return lb.join(tau, ["sensor_id", "t0", "d"], "left").where(F.col("tau").isNull() | (F.col(lb_column) <= F.col("tau"))).drop("tau")


def bounded(df: DataFrame, req: DataFrame, p: Params, how: str) -> DataFrame:
    """Every eligible segment with its bound ``lb`` of the kind ``p.bound``; 0 where a chain is empty."""
    kinds = {"q": "lb_q", "c": "lb_c", "max": "lb_tile" if how == "index" else "lb_max"}
    cand = all_candidates(df, req, p)
    lb = (indexed if how == "index" else direct)(df, req, p).select("sensor_id", "t0", "d", "t", F.col(kinds[p.bound]).alias("lb"))
    return cand.join(lb, ["sensor_id", "t0", "d", "t"], "left").withColumn("lb", F.coalesce("lb", F.lit(0.0)))


def suffix_knn(df: DataFrame, req: DataFrame, p: Params, strategy: str = "index", engine: str = "arrow", previous: DataFrame | None = None) -> DataFrame:
    """(sensor_id, t0, d, rank, t, dist): the k nearest segments of each request and length."""
    if engine == "arrow":
        return _arrow_knn(series.chunk(df, p), req, p, strategy)
    rho = p.longest if strategy == "scan_full" else p.rho
    if strategy in ("scan", "scan_full", "cascade"):
        measured = all_candidates(df, req, p).select("sensor_id", "t0", "d", "t", dtw.banded(F.col("q"), F.col("seg"), rho).alias("dist"))
    else:
        lb = bounded(df, req, p, strategy)
        if p.threshold.startswith("carry") and previous is not None:
            tau = threshold_by_carry(previous, lb, p, mode=p.threshold)
        else:
            tau = threshold_by_bound(lb, lb.drop("lb"), p, mode=p.threshold)
        measured = filtered(lb, tau).select("sensor_id", "t0", "d", "t", dtw.banded(F.col("q"), F.col("seg"), p.rho).alias("dist"))
    return select(measured, p.k).select("sensor_id", "t0", F.col("d").cast("int").alias("d"), F.col("rank").cast("int").alias("rank"), "t", "dist")


def neighbours_with_values(df: DataFrame, req: DataFrame, p: Params, strategy: str = "index") -> DataFrame:
    """Neighbours with their segments and outcomes: (.., seg, ys)."""
    return _arrow_knn(series.chunk(df, p), req, p, strategy, True)


def with_requests(chunks: DataFrame, req: DataFrame, p: Params) -> DataFrame:
    """Chunks beside the requests of their sensor, one row a chunk and request, pruned by eligibility."""
    side = req.withColumnRenamed("sensor_id", "__s")
    n = req.agg(F.sum(F.size("probe"))).first()[0] or 0
    side = F.broadcast(side) if n <= BROADCAST_VALUES else side
    return chunks.join(side, (chunks["sensor_id"] == side["__s"]) & (chunks["own_lo"] + p.h <= side["t0"])).drop("__s")


def _arrow_knn(chunks: DataFrame, req: DataFrame, p: Params, strategy: str, with_values: bool = False) -> DataFrame:
    """Local search per chunk (its own k best bound the global ones), then one merge.

    ``with_values`` adds what a cell needs, read where the values are at hand: ``seg`` and ``ys``
    (outcomes by horizon), so that no segment is built for a candidate that is not a neighbour.
    """
    rows = with_requests(chunks, req, p).select("sensor_id", "first_pos", "own_lo", "own_hi", "vals", "t0", "probe")

    def run(it):
        for batch in it:
            for lo in range(0, batch.num_rows, TOGETHER):
                part, out = batch.slice(lo, TOGETHER), []
                sensor, first, own_lo, own_hi, t0 = (part.column(i).to_pylist() for i in (0, 1, 2, 3, 5))
                many = [
                    (part.column(4)[i].values.to_numpy(zero_copy_only=False), first[i], own_lo[i], own_hi[i], part.column(6)[i].values.to_numpy(zero_copy_only=False), t0[i], (sensor[i], first[i]))
                    for i in range(part.num_rows)
                ]
                for i, found in enumerate(chunk_searches(many, p, strategy)):
                    c = many[i][0]
                    for d, t, dist, _ in found:
                        more = ()
                        if with_values:
                            own = [int(x) - first[i] for x in t]
                            more = ([c[x : x + d] for x in own], [c[[x + d - 1 + h for h in p.horizons]] for x in own])
                        out += zip([sensor[i]] * len(t), [t0[i]] * len(t), [d] * len(t), t.tolist(), dist.tolist(), *more)
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out, strict=True), types, strict=True)], names=names)

    kind = "sensor_id string, t0 long, d int, t long, dist double" + (", seg array<double>, ys array<double>" if with_values else "")
    names = [x.split()[0] for x in kind.split(", ")]
    types = (pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.list_(pa.float64()), pa.list_(pa.float64()))[: len(names)]
    local = rows.mapInArrow(run, kind)
    return select(local, p.k).select("sensor_id", "t0", "d", F.col("rank").cast("int").alias("rank"), "t", "dist", *names[5:])


def chunk_searches(rows: list[tuple], p: Params, strategy: str) -> list[list[tuple]]:
    """Per row (c, first, own_lo, own_hi, probe, t0, chunk key) and length: (d, starts, distances, measures)
    of the segments that end inside a chunk's own range.

    All rows' candidates are measured together, and rows of one chunk share its half of the index.
    Segments whose outcome is not known at t0 are never candidates; later values in the chunk can
    only widen an envelope, which stays a bound.
    """
    out: list[list[tuple]] = [[] for _ in rows]
    jobs, places = [], []
    known_key, index = None, None
    for i, (whole, first, own_lo, own_hi, probe, t0, key) in enumerate(rows):
        shift = (-first) % p.omega  # tiles begin at multiples of omega
        c = whole[: max(0, t0 - first + 1)]
        tb = None
        if strategy == "index" and len(whole) > shift and len(probe) >= p.omega:
            if index is None or key != known_key:
                index, known_key = kernels.TileIndex(whole[shift:], p.rho, p.omega), key
            index.build(probe, t0)
            tb = index.bounds(p.lengths)
        for d in p.lengths:
            if d > len(probe):
                continue
            lowest, last = own_lo - d + 1 - first, min(own_hi - d + 1, t0 - d + 1 - p.h) - first
            if p.exclude_overlap:
                last = min(last, t0 - 2 * d + 1 - first)
            if strategy == "cascade":
                t, dist = kernels.cascade(c, probe, d, p.k, last, p.rho, lowest)
                out[i].append((d, t + first, dist, {}))
                continue
            lb = None
            if strategy == "direct":
                lb = kernels.chosen(kernels.direct_bounds(c, probe, d, p.rho), p.bound)
            elif strategy == "index":
                lb = np.zeros(max(0, len(whole) - d + 1))
                if tb is not None:
                    own = kernels.chosen(tb[d], p.bound)
                    lb[shift : shift + len(own)] = own
            jobs.append({"c": c, "q": probe[len(probe) - d :], "k": p.k, "last": last, "lowest": lowest, "lb": lb})
            places.append((i, d, first))
    rho = p.longest if strategy == "scan_full" else p.rho
    for (i, d, first), (t, dist, info) in zip(places, kernels.knn_many(jobs, rho, p.threshold), strict=True):
        out[i].append((d, t + first, dist, info))
    return out


def prefix(nn: DataFrame, ks: tuple[int, ...]) -> DataFrame:
    """Neighbours of every smaller k from those of the largest: (.., k) with rank <= k."""
    return nn.select("*", F.explode(F.array(*map(F.lit, ks))).alias("k")).where(F.col("rank") <= F.col("k"))


def outcomes(nn: DataFrame, df: DataFrame, horizons: tuple[int, ...]) -> DataFrame:
    """Neighbours with the value h ticks after each, for every horizon: one search serves all."""
    wide = nn.select("*", F.explode(F.array(*map(F.lit, horizons))).alias("h"))
    y = df.select("sensor_id", F.col("pos").alias("__at"), F.col("value").alias("y"))
    return wide.withColumn("__at", F.col("t") + F.col("d") - 1 + F.col("h")).join(y, ["sensor_id", "__at"]).drop("__at")


def survivors(df: DataFrame, req: DataFrame, p: Params) -> DataFrame:
    """(bound, n, candidates) averaged over requests and lengths: how many pass each bound's own threshold."""
    cand = bounded(df, req, p.but(bound="max"), "index").select("sensor_id", "t0", "d", "t", "q", "seg")
    lb = indexed(df, req, p)
    out = None
    for kind, column in (("q", "lb_q"), ("c", "lb_c"), ("max", "lb_tile")):
        own = cand.join(lb.select("sensor_id", "t0", "d", "t", F.col(column).alias("lb")), ["sensor_id", "t0", "d", "t"], "left").withColumn("lb", F.coalesce("lb", F.lit(0.0)))
        tau = threshold_by_bound(own, own.drop("lb"), p)
        per = own.join(tau, ["sensor_id", "t0", "d"], "left").groupBy("sensor_id", "t0", "d").agg(F.count_if(F.col("tau").isNull() | (F.col("lb") <= F.col("tau"))).alias("n"), F.count(F.lit(1)).alias("c"))
        part = per.agg(F.lit(kind).alias("bound"), F.sum("n").alias("survivors"), F.sum("c").alias("candidates"), F.count(F.lit(1)).alias("queries"))
        out = part if out is None else out.unionByName(part)
    return out


def continuous(df: DataFrame, p: Params, steps: int, back: int | None = None) -> DataFrame:
    """(sensor_id, t0, d, rank, t, dist) for ``steps`` consecutive t0 that end ``back`` ticks before each series' end.

    One task a sensor: the index slides a step at a time and thresholds are carried over.
    """
    back = 0 if back is None else back

    def run(it):
        for many in _whole(it):
            rows = []
            for sensor, t0, d, t, dist in sliding_searches([(s, c, len(c) - back - steps) for s, c in many], steps, p):
                rows += [(sensor, t0, d, i + 1, int(x), float(y)) for i, (x, y) in enumerate(zip(t, dist, strict=True))]
            if rows:
                types = (pa.string(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.float64())
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows, strict=True), types, strict=True)], names=["sensor_id", "t0", "d", "rank", "t", "dist"])

    dealt = series.spread(df.select("sensor_id", "pos", F.col("value").cast("double").alias("value")), "sensor_id").sortWithinPartitions("sensor_id", "pos")
    return dealt.mapInArrow(run, NEIGHBOURS)


#: Sensors, and values of them, that a task searches in step with each other.
TOGETHER, TOGETHER_VALUES = 256, 4_000_000


def _whole(it):
    """Groups of whole sensors (id, values) from rows sorted by sensor and position."""
    held: list[tuple[str, np.ndarray]] = []
    sensor, parts, size = None, [], 0
    for batch in it:
        ids, values = batch.column(0), batch.column(2).to_numpy(zero_copy_only=False)
        code = ids.dictionary_encode()
        index = code.indices.to_numpy(zero_copy_only=False)
        cut = np.flatnonzero(np.concatenate(([True], index[1:] != index[:-1], [True]))) if len(index) else np.zeros(1, np.int64)
        for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            name = code.dictionary[int(index[a])].as_py()
            if parts and name != sensor:
                held.append((sensor, np.concatenate(parts)))
                size += len(held[-1][1])
                parts = []
                if len(held) >= TOGETHER or size >= TOGETHER_VALUES:
                    yield held
                    held, size = [], 0
            sensor = name
            parts.append(values[a:b])
    if parts:
        held.append((sensor, np.concatenate(parts)))
    if held:
        yield held


def sliding_searches(many: list[tuple[str, np.ndarray, int]], steps: int, p: Params):
    """(sensor, t0, d, starts, distances) of consecutive t0 of each (sensor, values, first t0), in step.

    Each sensor slides its own index and carries its thresholds over; what survives the bounds of
    a step is measured for all sensors together.
    """
    carried: dict[tuple[int, int], np.ndarray] = {}
    index: dict[int, kernels.TileIndex] = {}
    for step in range(steps):
        jobs, places = [], []
        for i, (sensor, c, start) in enumerate(many):
            t0 = start + step
            if t0 - p.longest + 1 < 0 or t0 >= len(c):
                continue
            if i not in index:
                index[i] = kernels.TileIndex(c[: t0 + 1], p.rho, p.omega)
                index[i].build(c[t0 - p.longest + 1 : t0 + 1], t0)
            else:
                index[i].slide(float(c[t0]))
            tb = index[i].bounds(p.lengths)
            for d in p.lengths:
                jobs.append({"c": c[: t0 + 1], "q": index[i].probe[p.longest - d :], "k": p.k, "last": t0 - d + 1 - p.h, "lb": kernels.chosen(tb[d], p.bound), "carried": carried.get((i, d))})
                places.append((i, sensor, t0, d))
        for (i, sensor, t0, d), (t, dist, _) in zip(places, kernels.knn_many(jobs, p.rho, "carry"), strict=True):
            carried[i, d] = t
            yield sensor, t0, d, t, dist


def sliding_search(c: np.ndarray, start: int, steps: int, p: Params):
    """(t0, d, starts, distances) of one sensor."""
    for _, t0, d, t, dist in sliding_searches([("", c, start)], steps, p):
        yield t0, d, t, dist
