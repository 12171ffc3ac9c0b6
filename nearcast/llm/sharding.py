"""Sharding by a Feistel permutation with cycle walking over global row numbers.

Rows are numbered by doc_id; the permutation, keyed by a seed, sends each number to a place;
place modulo the shard count is the shard, the quotient is the slot. Both can be computed from
number and row count alone, so any row can be found again without a lookup table. DataFrame
functions only: no Python runs on the executors.

The domain is a rectangle of ``a * b`` cells with ``a = ceil(sqrt(n))`` and ``b = ceil(n / a)``,
so less than ``a`` cells lie outside the row numbers. Additive rounds modulo a and modulo b
permute the rectangle; a cell outside is permuted again until it falls inside (cycle walking).
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm.common import documents, text_or_empty, written

ROUNDS = 4
PRIME = 2_147_483_647
SEED = 20_240_117
#: With n rows a cell is outside with a chance of less than n ** -0.5, so this many steps miss one with less than 10 ** -40.
LONG_WALK = 64
#: Bytes counted for a row besides its text.
ROW_BYTES = 16


def round_keys(seed: int) -> list[tuple[int, int]]:
    """A multiplier and an addend below the prime for each round, by a linear recurrence."""
    keys, x = [], seed % PRIME
    for _ in range(2 * ROUNDS):
        x = (x * 48_271 + 11) % PRIME
        keys.append(x)
    return list(zip(keys[::2], keys[1::2], strict=True))


def _mix(x: Column, key: tuple[int, int]) -> Column:
    t = (x * F.lit(key[0]) + F.lit(key[1])) % F.lit(PRIME)
    return (t * (t % F.lit(65_521)) + F.lit(key[1])) % F.lit(PRIME)


def rectangle(n: int) -> tuple[int, int, int]:
    """Sides of the domain and the number of steps after which every walk has ended."""
    a = max(1, math.isqrt(max(0, n - 1)) + 1)
    b = max(1, -(-n // a))
    return a, b, min(a * b - n + 1, LONG_WALK)


def permuted(number: Column, n: int, seed: int = SEED) -> Column:
    """The place of row ``number`` among n rows."""
    a, b, steps = rectangle(n)

    def once(cell: Column) -> Column:
        left, right = F.expr("0L") + cell % F.lit(a), (cell - cell % F.lit(a)) / F.lit(a)
        right = right.cast("long")
        for i, key in enumerate(round_keys(seed)):
            if i % 2 == 0:
                left = (left + _mix(right, key)) % F.lit(a)
            else:
                right = (right + _mix(left, key)) % F.lit(b)
        return right * F.lit(a) + left

    inside = F.lit(n)
    walk = F.aggregate(F.sequence(F.lit(1), F.lit(steps)), F.lit(-1).cast("long"), lambda at, i: F.when((at >= 0) & (at < inside), at).otherwise(once(F.when(at < 0, number).otherwise(at))))
    return F.when(walk < inside, walk).otherwise(F.raise_error(F.lit("a cycle walk did not end")).cast("long"))


def numbered(rows: DataFrame, by: str) -> DataFrame:
    """``rows`` with a gapless ``number`` from 0 in the order of ``by``, nulls first.

    One range shuffle; ties are dealt over several partitions. The numbers before each partition
    come from a table with one row a partition, whose sums are quadratic in the partitions (fine
    to some ten thousand).
    """
    parts = rows.withColumn("__tie", F.monotonically_increasing_id()).repartitionByRange(F.col(by).asc_nulls_first(), F.col("__tie"))
    sorted_ = parts.sortWithinPartitions(F.col(by).asc_nulls_first(), "__tie").drop("__tie")
    placed = written(sorted_.withColumn("__p", F.spark_partition_id()).withColumn("__at", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))))
    counts = placed.groupBy("__p").agg(F.count(F.lit(1)).alias("c"))
    # one row a partition: gathered as one array, whose prefix sums are the numbers before each partition
    table = counts.agg(F.sort_array(F.collect_list(F.struct("__p", "c"))).alias("all"))
    before = table.select(F.explode(F.transform("all", lambda x: F.struct(
        x["__p"].alias("__q"),
        F.aggregate(F.filter("all", lambda y: y["__p"] < x["__p"]), F.lit(0).cast("long"), lambda s, y: s + y["c"]).alias("before"),
    ))).alias("r")).select("r.*")
    out = placed.join(F.broadcast(before), placed["__p"] == before["__q"])
    return out.withColumn("number", F.col("before") + F.col("__at")).drop("__p", "__at", "__q", "before")


def shard(docs: DataFrame, shards: int = 40, seed: int = SEED) -> DataFrame:
    """One row per row of ``docs``: doc_id, size, text_crc32, law, shard, slot, grown_shard.

    Law ``rows``: shard counts differ by one at most. Rows of equal texts are groups only to the laws
    that keep groups together; this one places each row by its number alone. A null text has no bytes (crc32 0). Null
    doc_ids are numbered first; repeated rows are told apart by their place only. An empty table
    gives an empty result; extra columns are ignored.
    """
    data = F.encode(text_or_empty(), "UTF-8")
    slim = docs.select("doc_id", (F.octet_length(text_or_empty()).cast("long") + ROW_BYTES).alias("size"), F.crc32(data).alias("text_crc32"))
    rows = numbered(slim, "doc_id")
    n = max(1, rows.count())
    placed = rows.withColumn("place", permuted(F.col("number"), n, seed))
    return placed.select(
        "doc_id", "size", "text_crc32", F.lit("rows").alias("law"), (F.col("place") % shards).cast("int").alias("shard"),
        F.floor(F.col("place") / shards).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )


def op6_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard(documents(spark, sf_dir))
