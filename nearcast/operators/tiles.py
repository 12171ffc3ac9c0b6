"""The two-level table as relations.

``history`` and ``probe`` cut tiles and slots, ``bounds`` compares them, ``suffix_bounds`` reads
the bounds of all probe lengths off one running sum along slot chains. See ``functions.kernels``
for the positions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from nearcast.functions import bounds as B
from nearcast.params import Params


def chain(d: int, b: int, omega: int) -> list[int]:
    """Slots b, b + omega, ... that lie within a probe of length d."""
    return [b + j * omega for j in range((d - b) // omega)] if d > b else []


def chains(d: int, omega: int) -> list[list[int]]:
    return [c for b in range(omega) if (c := chain(d, b, omega))]


def chain_map(requests: DataFrame, p: Params) -> DataFrame:
    """(sensor_id, t0, d, b, slots, last_slot, last_end) of every chain of each request's probe, and where its last slot ends."""
    rows = [(d, c[0], len(c), c[-1]) for d in p.lengths for c in chains(d, p.omega)]
    fits = F.filter(F.array(*[F.struct(*[F.lit(x).cast("long").alias(n) for x, n in zip(r, ("d", "b", "slots", "last_slot"), strict=True)]) for r in rows]), lambda c: c["d"] <= F.size("probe"))
    return requests.select("sensor_id", "t0", F.explode(fits).alias("c")).select("sensor_id", "t0", "c.*", (F.col("t0") - F.col("c.last_slot")).alias("last_end"))


def align(r: int, b: int, d: int, omega: int) -> int:
    """Start of the segment of length d whose end lies b points after the end of tile r."""
    return (r + 1) * omega + b - d


def align_expr(r: Column, b: Column, d: Column, omega: int) -> Column:
    return (r + 1) * F.lit(omega) + b - d


def owner(t: Column, d: Column, omega: int) -> tuple[Column, Column]:
    """The (slot, tile) whose alignment is segment t of length d."""
    end = t + d
    return F.pmod(end, F.lit(omega)).cast("long"), (F.floor(end / omega) - 1).cast("long")


def history(df: DataFrame, p: Params) -> DataFrame:
    """(sensor_id, r, vals, lo, hi): whole tiles with the history's envelope."""
    e = B.envelope(df, p.rho)
    packed = e.groupBy("sensor_id", F.floor(F.col("pos") / p.omega).alias("r")).agg(F.sort_array(F.collect_list(F.struct("pos", "value", "lo", "hi"))).alias("v"))
    part = lambda name: F.transform("v", lambda x: x[name]).alias("vals" if name == "value" else name)
    return packed.where(F.size("v") == p.omega).select("sensor_id", "r", part("value"), part("lo"), part("hi"))


def probe(requests: DataFrame, p: Params) -> DataFrame:
    """(sensor_id, t0, b, e, vals, lo, hi): all slots of each request's long probe, from the right."""
    lo, hi = B.envelope_arrays(F.col("probe"), p.rho)
    wide = requests.select("sensor_id", "t0", "probe", lo.alias("plo"), hi.alias("phi"))
    slots = wide.select("*", F.explode(F.sequence(F.lit(0), F.lit(p.longest - p.omega))).alias("b"))
    at = F.lit(p.longest - p.omega + 1) - F.col("b")
    cut = lambda x, name: F.slice(x, at, F.lit(p.omega)).alias(name)
    return slots.select("sensor_id", "t0", F.col("b").cast("long").alias("b"), (F.col("t0") - F.col("b")).alias("e"), cut("probe", "vals"), cut("plo", "lo"), cut("phi", "hi"))


def bounds(slots: DataFrame, tiles: DataFrame) -> DataFrame:
    """(sensor_id, t0, e, b, r, lb_q, lb_c): every slot of a sensor against every tile of it.

    Requests are few beside the history: the slots are the side to broadcast when Spark finds them
    small; otherwise both sides are partitioned by sensor.
    """
    s = slots.select("sensor_id", "t0", "e", "b", F.col("vals").alias("q"), F.col("lo").alias("qlo"), F.col("hi").alias("qhi"))
    both = tiles.join(s, "sensor_id")
    return both.select("sensor_id", "t0", "e", "b", "r", B.outside(F.col("qlo"), F.col("qhi"), F.col("vals")).alias("lb_q"), B.outside(F.col("lo"), F.col("hi"), F.col("q")).alias("lb_c"))


def suffix_bounds(tile_bounds: DataFrame, p: Params) -> DataFrame:
    """(sensor_id, t0, d, t, lb_q, lb_c, lb_tile) of all lengths, by one running sum.

    Along a chain the slot moves left by a tile as the tile does, so slot + tiles times omega is
    constant: its running sums, read after m steps, are the bounds of every length whose chain has
    m slots. Lengths without a slot at b have no row (bound 0).
    """
    w = p.omega
    j = F.floor(F.col("b") / w).cast("long")
    keyed = tile_bounds.select("sensor_id", "t0", (F.col("b") % w).alias("b0"), j.alias("j"), (F.col("r") + j).alias("anchor"), "lb_q", "lb_c")
    along = Window.partitionBy("sensor_id", "t0", "b0", "anchor").orderBy("j").rowsBetween(Window.unboundedPreceding, 0)
    run = keyed.select("*", F.sum("lb_q").over(along).alias("sq"), F.sum("lb_c").over(along).alias("sc"), F.count(F.lit(1)).over(along).alias("seen"))
    # lengths by (b0, steps): a literal of one entry a length and slot, in the plan
    ends = F.filter(F.array(*[F.struct(F.lit(b).cast("long").alias("b0"), F.lit((d - b) // w).cast("long").alias("m"), F.lit(d).alias("d")) for d in p.lengths for b in range(min(w, d)) if (d - b) // w]), lambda x: (x["b0"] == F.col("b0")) & (x["m"] == F.col("j") + 1))
    read = run.where(F.col("seen") == F.col("j") + 1).select("*", F.explode(ends).alias("end"))
    d = F.col("end.d")
    t = align_expr(F.col("anchor"), F.col("b0"), d, w)
    return read.select("sensor_id", "t0", d.alias("d"), t.alias("t"), F.col("sq").alias("lb_q"), F.col("sc").alias("lb_c"), F.greatest("sq", "sc").alias("lb_tile")).where("t >= 0")


def slide(old: DataFrame, request: DataFrame, tiles: DataFrame, p: Params) -> DataFrame:
    """Tile bounds of a request one step later from those of the step before.

    Slots keep their absolute end e, so the step drops what left the probe and computes the newest
    slot and the rho before it, whose envelope the new point changes. The oldest rho slots are
    refreshed too: the point that left made their envelope wider, still a bound, but a looser one. Tiles whose envelope or
    content the longer history changes (r >= (t0 - rho) div omega) are computed anew on every slot.
    """
    slots = probe(request, p)
    now = slots.select("sensor_id", F.col("t0").alias("now"), "e", F.col("b").alias("at"))
    stale_tile = F.floor((F.col("now") - p.rho) / p.omega)
    old_end = p.longest - p.omega - p.rho
    fresh = (F.col("b") <= p.rho) | (F.col("b") > old_end)
    kept = old.drop("t0", "b").join(now, ["sensor_id", "e"]).where((F.col("at") > p.rho) & (F.col("at") <= old_end) & (F.col("r") < stale_tile))
    kept = kept.select("sensor_id", F.col("now").alias("t0"), "e", F.col("at").alias("b"), "r", "lb_q", "lb_c")
    newest = bounds(slots.where(fresh), tiles)
    last = bounds(slots.where(~fresh), tiles.join(request.select("sensor_id", F.col("t0").alias("now")), "sensor_id").where(F.col("r") >= stale_tile).drop("now"))
    return kept.unionByName(newest).unionByName(last)
