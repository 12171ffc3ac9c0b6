"""Readings, regular ticks, segments, pairs, chunks: everything that precedes a search.

A reading is (sensor_id, pos, value). Missing values (null, NaN, infinite) count as absent.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from nearcast.params import Params

def by_pos():
    return Window.partitionBy("sensor_id").orderBy("pos")



def readings(df: DataFrame, sensor: Column | str, ts: Column | str, value: Column | str) -> DataFrame:
    """(sensor_id, ts, value) of a table; unusable values are dropped."""
    col = lambda x: F.col(x) if isinstance(x, str) else x
    out = df.select(col(sensor).cast("string").alias("sensor_id"), col(ts).alias("ts"), col(value).cast("double").alias("value"))
    return out.where("sensor_id is not null and ts is not null and value is not null and not isnan(value) and abs(value) < double('Infinity')")


def melt(df: DataFrame, entity: str, ts: str, measures: list[str]) -> DataFrame:
    """One sensor for each entity and measure, named ``entity|measure``."""
    long = df.select(entity, ts, *[F.col(m).cast("double").alias(m) for m in measures]).unpivot([entity, ts], measures, "measure", "value")
    return readings(long, F.concat_ws("|", F.col(entity).cast("string"), "measure"), ts, "value")


def number(df: DataFrame, *order: str) -> DataFrame:
    """(sensor_id, pos, value): positions from 0 in the order given (default ts, value)."""
    by = Window.partitionBy("sensor_id").orderBy(*(order or ("ts", "value")))
    return df.select("sensor_id", (F.row_number().over(by) - 1).cast("long").alias("pos"), "value")


def resample(df: DataFrame, every: int, agg: str = "avg", fill: str = "linear") -> DataFrame:
    """Regular ticks of ``every`` seconds: (sensor_id, pos, value), pos from the sensor's first tick.

    Bins need no sort: pos is plain arithmetic. ``fill`` is linear, locf, zero or none.
    """
    tick = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / every).cast("long")
    binned = df.select("sensor_id", tick.alias("tick"), "value").groupBy("sensor_id", "tick").agg(F.expr(f"{agg}(value)").cast("double").alias("value"))
    span = binned.groupBy("sensor_id").agg(F.min("tick").alias("first"), F.max("tick").alias("last"))
    if fill == "none":
        return binned.join(span, "sensor_id").select("sensor_id", (F.col("tick") - F.col("first")).alias("pos"), "value")
    calendar = span.select("sensor_id", "first", F.explode(F.sequence("first", "last")).alias("tick"))
    full = calendar.join(binned, ["sensor_id", "tick"], "left").select("sensor_id", (F.col("tick") - F.col("first")).alias("pos"), "value")
    if fill == "zero":
        return full.select("sensor_id", "pos", F.coalesce("value", F.lit(0.0)).alias("value"))
    back, ahead = by_pos().rowsBetween(Window.unboundedPreceding, 0), by_pos().rowsBetween(0, Window.unboundedFollowing)
    before = F.last("value", ignorenulls=True).over(back)
    if fill == "locf":
        return full.select("sensor_id", "pos", before.alias("value"))
    at = F.when(F.col("value").isNotNull(), F.col("pos"))
    p0, p1 = F.last(at, ignorenulls=True).over(back), F.first(at, ignorenulls=True).over(ahead)
    after = F.first("value", ignorenulls=True).over(ahead)
    whole = full.select("sensor_id", "pos", F.col("value").alias("own"), before.alias("v0"), after.alias("v1"), p0.alias("p0"), p1.alias("p1"))
    line = F.col("v0") + (F.col("v1") - F.col("v0")) * (F.col("pos") - F.col("p0")) / (F.col("p1") - F.col("p0"))
    return whole.select("sensor_id", "pos", F.coalesce("own", line).alias("value"))


def znorm(df: DataFrame, until: int | None = None) -> DataFrame:
    """Per-sensor normalisation with the mean and deviation of positions up to ``until`` (default all);
    a constant series becomes zeros. Adds ``mean`` and ``sd``."""
    base = df if until is None else df.where(F.col("pos") <= until)
    stats = base.groupBy("sensor_id").agg(F.avg("value").alias("mean"), F.stddev_pop("value").alias("sd"))
    z = F.when(F.col("sd") > 0, (F.col("value") - F.col("mean")) / F.col("sd")).otherwise(F.lit(0.0))
    return df.join(stats, "sensor_id").select("sensor_id", "pos", z.alias("value"), "mean", "sd")


def segments(df: DataFrame, d: int, stride: int = 1) -> DataFrame:
    """(sensor_id, t, seg) of every run of d values that starts at a multiple of ``stride``."""
    w = by_pos().rowsBetween(0, d - 1)
    out = df.select("sensor_id", F.col("pos").alias("t"), F.collect_list("value").over(w).alias("seg"))
    return out.where((F.size("seg") == d) & (F.col("t") % stride == 0))


def pairs(df: DataFrame, d: int, h: int) -> DataFrame:
    """(sensor_id, t, seg, y): each segment with the value h ticks after its last point."""
    w = by_pos().rowsBetween(0, d - 1)
    out = df.select("sensor_id", F.col("pos").alias("t"), F.collect_list("value").over(w).alias("seg"), F.lead("value", d - 1 + h).over(by_pos()).alias("y"))
    return out.where((F.size("seg") == d) & F.col("y").isNotNull())


def spread(df: DataFrame, *keys: str) -> DataFrame:
    """Rows dealt by key to a stated number of tasks, several a core.

    Adaptive execution would merge them by their few bytes, but the work behind a row is what counts.
    """
    spark = df.sparkSession
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 3 * spark.sparkContext.defaultParallelism)
    return df.repartition(n, *keys)


def chunk(df: DataFrame, p: Params, tiles_per_chunk: int | None = None) -> DataFrame:
    """(sensor_id, chunk_id, first_pos, own_lo, own_hi, vals): blocks of whole tiles with halos.

    A segment belongs to the chunk of its last point. The left halo (longest - 1, rounded up to
    whole tiles) holds its start; the right one (rho or the largest horizon) its envelope and outcome.
    A point is copied to the chunks whose halo it is in, mostly one.
    """
    size = (tiles_per_chunk or p.tiles_per_chunk) * p.omega
    left = -(-(p.longest - 1 + p.rho) // p.omega) * p.omega
    right = max(p.rho, p.h)
    pos = F.col("pos")
    lo, hi = F.greatest(F.lit(0), F.floor((pos - right) / size)).cast("long"), F.floor((pos + left) / size).cast("long")
    last = df.groupBy("sensor_id").agg(F.max("pos").alias("last"))
    owned = df.join(last, "sensor_id").select("sensor_id", "pos", "value", "last", F.explode(F.sequence(lo, hi)).alias("chunk_id")).where(F.col("chunk_id") * size <= F.col("last"))
    packed = spread(owned, "sensor_id", "chunk_id").groupBy("sensor_id", "chunk_id").agg(F.min("pos").alias("first_pos"), F.first("last").alias("last"), F.sort_array(F.collect_list(F.struct("pos", "value"))).alias("v"))
    return packed.select("sensor_id", "chunk_id", "first_pos", (F.col("chunk_id") * size).alias("own_lo"), F.least(F.col("chunk_id") * size + size - 1, F.col("last")).alias("own_hi"), F.transform("v", lambda x: x["value"]).alias("vals"))


def holdout(df: DataFrame, n: int = 1000, where: str = "end", seed: int = 0) -> DataFrame:
    """``df`` plus ``held_out``: the last n points, or a window of n that each sensor's seeded hash picks."""
    last = df.groupBy("sensor_id").agg(F.max("pos").alias("last"))
    start = F.col("last") - (n - 1)
    if where == "random":
        start = F.pmod(F.xxhash64("sensor_id", F.lit(seed)), F.greatest(F.col("last") - (n - 2), F.lit(1)))
    out = df.join(last.withColumn("start", F.greatest(start, F.lit(0))), "sensor_id")
    return out.select("sensor_id", "pos", "value", ((F.col("pos") >= F.col("start")) & (F.col("pos") < F.col("start") + n)).alias("held_out"))


def replicate(df: DataFrame, times: int) -> DataFrame:
    """``times`` copies of every sensor, named ``id#copy``; a row makes its copies in place."""
    if times < 1:
        return df.limit(0)
    rest = [c for c in df.columns if c != "sensor_id"]
    wide = df.select("sensor_id", *rest, F.explode(F.sequence(F.lit(0), F.lit(times - 1))).alias("__copy"))
    return wide.select(F.concat_ws("#", "sensor_id", F.col("__copy").cast("string")).alias("sensor_id"), *rest)


def thin(df: DataFrame, fraction: float, how: str = "tail") -> DataFrame:
    """Less history: the last share of each series, or a hash sample of tile-sized blocks of it."""
    if how == "tail":
        last = df.groupBy("sensor_id").agg(F.max("pos").alias("last"))
        kept = df.join(last, "sensor_id").where(F.col("pos") > F.floor((F.col("last") + 1) * (1 - fraction)) - 1)
        return kept.select("sensor_id", "pos", "value")
    return df.where(F.pmod(F.xxhash64("sensor_id", F.floor(F.col("pos") / 64)), F.lit(10_000)) < int(fraction * 10_000))


def planted(df: DataFrame, period: int, amp: int, drift: int = 0, switch_at: int | None = None) -> DataFrame:
    """``df`` plus a known integer component of pos: a triangle wave, a trend in steps, a change of regime.

    Integers only, so that any engine computes exactly the same series.
    """
    phase = F.col("pos") % period
    wave = F.abs(phase * 2 - period) * amp
    step = F.floor(F.col("pos") * drift / 100)
    late = F.lit(False) if switch_at is None else F.col("pos") >= switch_at
    level = F.when(late, -wave + 3 * amp * period / 2).otherwise(wave)
    return df.select("sensor_id", "pos", (F.col("value") + level + step).cast("double").alias("value"))
