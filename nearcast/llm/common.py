"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space as every contract of this subpackage means it.
WS = "[\\x20\\x09-\\x0D]"
#: A group counts as heavy from this share of the rows, so at most 1/HEAVY_SHARE groups are heavy.
HEAVY_SHARE = 1 / 2048
#: Rows of a side that may be broadcast; its size is counted before.
BROADCAST_ROWS = 2_000_000
#: Spark's setting by which the shuffle files of a query go when it has ended, not when the driver happens to collect its garbage.
TIDY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: ``spark.checkpoint.dir`` of the session.

    Only where one process is the whole cluster (tests) an unset one is made; elsewhere that is an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir has to name a folder that all executors share")
        base = getattr(shared_dir, "own", None)
        if not base:
            base = shared_dir.own = "file://" + tempfile.mkdtemp(prefix="nearcast-")
    return base.rstrip("/")


def _stored(spark: SparkSession) -> str:
    """This application's own part of the shared folder."""
    return f"{shared_dir(spark)}/nearcast/{spark.sparkContext.applicationId}"


def written(df: DataFrame) -> DataFrame:
    """Cut the lineage: store ``df`` as Parquet in the shared folder and read it back.

    What follows no longer depends on this plan, so a lost executor costs only the tasks
    that were running. The shuffle files behind it go at once, as nothing reads them again; the
    stored files go when the application ends, or with ``clear``.
    """
    spark = df.sparkSession
    path = f"{_stored(spark)}/{uuid.uuid4().hex}"
    kept = spark.conf.get(TIDY, None)
    spark.conf.set(TIDY, "true")
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.unset(TIDY) if kept is None else spark.conf.set(TIDY, kept)
    _file_system(spark, path).deleteOnExit(spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path))
    return spark.read.schema(df.schema).parquet(path)


def _file_system(spark: SparkSession, path: str):
    return spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def clear(spark: SparkSession) -> None:
    """Delete all that ``written`` stored; results that are not stored elsewhere can't be read after it."""
    path = _stored(spark)
    _file_system(spark, path).delete(spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path), True)


def light(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """``run`` over a task's batches, after which freed memory goes back to the system.

    Spark keeps its Python workers for the next tasks; without this each keeps the peak of the
    largest task it ever had, beside an executor's heap.
    """

    def task(it):
        try:
            yield from run(it)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
            if trim is not None:
                trim(0)

    return task


def unused(columns: list[str], *names: str) -> list[str]:
    """``names`` with underscores added until they differ from all ``columns``, whatever the case."""
    taken = {c.lower() for c in columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def attach(rows: DataFrame, groups: DataFrame, key: str, n_rows: int, size: str = "group_size") -> DataFrame:
    """``rows`` left-joined to ``groups`` (one row a key, column ``size``), safe for hot keys.

    The at most ``1 / HEAVY_SHARE`` groups that hold more than that share of the rows are
    broadcast, so their rows stay where they are; all other keys are joined by a shuffle in
    which no key is hot. ``groups`` has to be a written table: it is read twice.
    """
    heavy_at = max(64.0, n_rows * HEAVY_SHARE)
    values = [c for c in groups.columns if c != key]
    heavy = groups.where(F.col(size) >= heavy_at).select(key, F.struct(*values).alias("__h"))
    light = groups.where(F.col(size) < heavy_at).select(F.col(key).alias("__key"), F.struct(*values).alias("__l"))
    out = rows.join(F.broadcast(heavy), key, "left")
    # a row that has met its heavy group keeps the join key null and needs no partner
    met = out.where(F.col("__h").isNotNull()).withColumn("__v", F.col("__h")).drop("__h")
    rest = out.where(F.col("__h").isNull()).drop("__h")
    rest = rest.join(light, rest[key] == light["__key"], "left").withColumn("__v", F.col("__l")).drop("__key", "__l")
    both = met.unionByName(rest)
    return both.select(*[c for c in rows.columns], *[F.col("__v")[v].alias(v) for v in values])
