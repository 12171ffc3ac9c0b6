"""Readers and writers: readings files, the chunk table, forecasts, and a replay source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from nearcast.operators import series
from nearcast.params import Params

READINGS = T.StructType([T.StructField("sensor_id", T.StringType()), T.StructField("ts", T.TimestampType()), T.StructField("value", T.DoubleType())])
POINTS = T.StructType([T.StructField("sensor_id", T.StringType()), T.StructField("pos", T.LongType()), T.StructField("value", T.DoubleType())])


def read_readings(spark: SparkSession, path: str, form: str = "parquet", schema: T.StructType = READINGS, **options: str) -> DataFrame:
    """Readings from csv, json, orc or parquet with a fixed schema: nothing is inferred."""
    return spark.read.format(form).options(**options).schema(schema).load(path)


def write_chunks(df: DataFrame, path: str, p: Params, buckets: int = 64) -> None:
    """The chunk table: partitioned by sensor bucket, sorted by position so that file statistics skip chunks."""
    chunks = series.chunk(df, p).withColumn("bucket", F.pmod(F.xxhash64("sensor_id"), F.lit(buckets)).cast("int"))
    chunks.repartition("bucket").sortWithinPartitions("bucket", "sensor_id", "first_pos").write.mode("overwrite").partitionBy("bucket").parquet(path)


def read_chunks(spark: SparkSession, path: str, sensors: list[str] | None = None, until: int | None = None, buckets: int = 64) -> DataFrame:
    """Chunks of some sensors up to a position; both conditions reach the scan."""
    df = spark.read.parquet(path)
    if sensors is not None:
        wanted = [r.b for r in spark.createDataFrame([(s,) for s in sensors], "s string").select(F.pmod(F.xxhash64("s"), F.lit(buckets)).cast("int").alias("b")).distinct().collect()]
        df = df.where(F.col("bucket").isin(wanted) & F.col("sensor_id").isin(sensors))
    return df if until is None else df.where(F.col("first_pos") <= until)


#: Batches that a reader merges before they are folded into one.
MOST_BATCHES = 16
KEY = ("sensor_id", "t0", "h")


def _committed(spark: SparkSession, path: str) -> tuple[object, list[tuple[int, str]]]:
    """The file system, and (number, folder) of the last fold and of the batches after it."""
    hadoop = spark._jvm.org.apache.hadoop.fs
    fs = hadoop.Path(path).getFileSystem(spark._jsc.hadoopConfiguration())
    names = [s.getPath().getName() for s in fs.listStatus(hadoop.Path(path))] if fs.exists(hadoop.Path(path)) else []
    whole = [(int(n[1:]), n) for n in names if n[:1] in "vc" and n[1:].isdigit() and fs.exists(hadoop.Path(f"{path}/{n}/_SUCCESS"))]
    fold = max((n for n in whole if n[1][0] == "c"), default=None)
    return fs, sorted(([fold] if fold else []) + [n for n in whole if n[1][0] == "v" and (fold is None or n[0] > fold[0])])


def upsert_forecasts(batch: DataFrame, path: str, most: int = MOST_BATCHES) -> None:
    """Add a batch whose rows replace older ones of the same (sensor_id, t0, h); a replayed batch changes nothing.

    A batch is one folder of its own, committed by Spark's marker file; nothing older is read or
    written. After ``most`` of them all are folded into one, and the folded folders go. Of rows of
    one batch with equal keys that with the largest values stays.
    """
    spark = batch.sparkSession
    fs, known = _committed(spark, path)
    number = known[-1][0] + 1 if known else 0
    rest = [c for c in batch.columns if c not in KEY]
    one = batch.groupBy(*KEY).agg(F.max(F.struct(*rest)).alias("__r")).select(*KEY, "__r.*").select(*batch.columns)
    one.write.mode("overwrite").parquet(f"{path}/v{number}")
    if len(known) + 1 >= most:
        read_forecasts(spark, path).write.mode("overwrite").parquet(f"{path}/c{number}")
        for _, name in [*known, (number, f"v{number}")]:
            fs.delete(spark._jvm.org.apache.hadoop.fs.Path(f"{path}/{name}"), True)


def read_forecasts(spark: SparkSession, path: str) -> DataFrame:
    """The latest row of every key."""
    _, known = _committed(spark, path)
    both = None
    for number, name in known:
        part = spark.read.parquet(f"{path}/{name}").withColumn("__v", F.lit(number))
        both = part if both is None else both.unionByName(part)
    last = Window.partitionBy(*KEY).orderBy(F.desc("__v"))
    return both.withColumn("__n", F.row_number().over(last)).where("__n = 1").drop("__n", "__v")


def register_replay(spark: SparkSession) -> None:
    """Source ``sensor_replay``: options sensors, points, period, step; batch and stream, tick by tick."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

    def value(sensor: int, pos: int, period: int) -> float:
        return float(abs(pos % period * 2 - period) + (pos * 7 + sensor * 3) % 5)

    class Part(InputPartition):
        def __init__(self, sensor: int) -> None:
            self.sensor = sensor

    class Reader(DataSourceReader):
        def __init__(self, o) -> None:
            self.sensors, self.points, self.period = int(o.get("sensors", 1)), int(o.get("points", 100)), int(o.get("period", 24))

        def partitions(self):
            return [Part(s) for s in range(self.sensors)]

        def read(self, partition):
            for pos in range(self.points):
                yield (f"s{partition.sensor}", pos, value(partition.sensor, pos, self.period))

    class Stream(SimpleDataSourceStreamReader):
        def __init__(self, o) -> None:
            self.sensors, self.points, self.period, self.step = int(o.get("sensors", 1)), int(o.get("points", 100)), int(o.get("period", 24)), int(o.get("step", 10))

        def initialOffset(self):
            return {"pos": 0}

        def read(self, start):
            end = min(start["pos"] + self.step, self.points)
            return iter(self._rows(start["pos"], end)), {"pos": end}

        def readBetweenOffsets(self, start, end):
            return iter(self._rows(start["pos"], end["pos"]))

        def _rows(self, lo, hi):
            return [(f"s{s}", pos, value(s, pos, self.period)) for pos in range(lo, hi) for s in range(self.sensors)]

    class Replay(DataSource):
        @classmethod
        def name(cls) -> str:
            return "sensor_replay"

        def schema(self) -> str:
            return "sensor_id string, pos long, value double"

        def reader(self, schema):
            return Reader(self.options)

        def simpleStreamReader(self, schema):
            return Stream(self.options)

    spark.dataSource.register(Replay)
