"""Exact dedup with two-pass Bloom filtering.

Pass one sets, for each text's digest, ``HASHES`` positions of a Bloom filter that tells
positions set once from positions set again; positions shuffle, 16 bytes each, pre-aggregated.
A digest may be repeated only if all its positions were set again. Pass two probes: rows that
cannot be repeated pass straight through, and only the others shuffle, slim (digest and id, no
text), pre-aggregated. A filter of bounded size is broadcast; a larger one is dealt by its words
and met by the rows' positions, so it still clears the same rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm.common import BROADCAST_ROWS, WS, attach, documents, text_or_empty, unused, written

HASHES = 2
#: Filter bits for each row, rounded up to a power of two.
BITS_PER_ROW = 16
#: Largest filter. Beyond it more rows are probed as possibly repeated, and results stay exact.
MAX_LOG_BITS = 34


def normalised(text: Column) -> Column:
    return F.regexp_replace(text, WS + "+", " ")


def _positions(log_bits: int) -> list[Column]:
    mask = F.lit((1 << log_bits) - 1)
    return [F.xxhash64(F.col("digest"), F.lit(i)).bitwiseAND(mask) for i in range(HASHES)]


def _log_bits(n_rows: int) -> int:
    return min(MAX_LOG_BITS, max(12, (max(1, n_rows) * BITS_PER_ROW - 1).bit_length()))


def repeated_bits(digests: DataFrame, log_bits: int) -> DataFrame:
    """The filter's second layer: words of 64 bits, of which those set at least twice are on."""
    again = (
        digests.select(F.explode(F.array(*_positions(log_bits))).alias("p"))
        .groupBy("p").agg(F.count(F.lit(1)).alias("n")).where("n >= 2")
    )
    bit = F.expr("shiftleft(1L, cast(p & 63 as int))")
    return again.groupBy(F.shiftright("p", 6).alias("word")).agg(F.bit_or(bit).alias("bits"))


def probed(digests: DataFrame, words: DataFrame, n_words: int, log_bits: int, most: int | None = None) -> DataFrame:
    """``digests`` (digest, row and more) plus ``suspect``: whether all positions of the digest were set again."""
    if n_words > (BROADCAST_ROWS if most is None else most):
        return _probed_by_shuffle(digests, words, log_bits)
    out = digests
    for i, p in enumerate(_positions(log_bits)):
        side = F.broadcast(words.select(F.col("word").alias(f"__w{i}"), F.col("bits").alias(f"__b{i}")))
        out = out.withColumn(f"__p{i}", p)
        out = out.join(side, F.shiftright(f"__p{i}", 6) == F.col(f"__w{i}"), "left")
    hit = F.lit(True)
    for i in range(HASHES):
        hit = hit & F.coalesce(F.expr(f"shiftrightunsigned(__b{i}, cast(__p{i} & 63 as int)) & 1L") == 1, F.lit(False))
    return out.select(*digests.columns, hit.alias("suspect"))


def _probed_by_shuffle(digests: DataFrame, words: DataFrame, log_bits: int) -> DataFrame:
    """As ``probed``: positions (16 bytes, no digest) meet the filter's words, and rows whose positions all hit are suspects."""
    at = digests.select("row", F.explode(F.array_distinct(F.array(*_positions(log_bits)))).alias("p"))
    at = at.withColumn("word", F.shiftright("p", 6)).join(words.hint("shuffle_hash"), "word", "left")
    miss = F.coalesce(F.expr("shiftrightunsigned(bits, cast(p & 63 as int)) & 1L"), F.lit(0)) == 0
    hit = at.groupBy("row").agg(F.max(miss.cast("int")).alias("missed")).where("missed = 0").select("row")
    return digests.join(hit.withColumn("__hit", F.lit(True)), "row", "left").select(*digests.columns, F.col("__hit").isNotNull().alias("suspect"))


def classify(docs: DataFrame) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    A null text counts as empty. A null doc_id comes after all others when the row that stays
    is chosen. Of rows that tie on the text and the smallest doc_id exactly one has ``kept``.
    An empty table gives an empty result; extra columns are ignored.
    """
    digests = written(docs.select(
        F.col("doc_id"),
        F.unhex(F.sha2(normalised(text_or_empty()), 256)).alias("digest"),
    ).withColumn("row", F.monotonically_increasing_id()))
    n = digests.count()
    log_bits = _log_bits(n)
    words = written(repeated_bits(digests, log_bits))
    rows = written(probed(digests, words, words.count(), log_bits))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id"), F.col("row")))
    groups = (
        rows.where("suspect").groupBy("digest")
        .agg(first.alias("first"), F.count(F.lit(1)).alias("group_size"))
        .select("digest", F.col("first.doc_id").alias("keep_id"), F.col("first.row").alias("keep_row"), "group_size")
    )
    alone = rows.where(~F.col("suspect")).select(
        "doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"), "digest"
    )
    met = attach(rows.where("suspect").drop("suspect"), written(groups), "digest", n).select(
        "doc_id", "keep_id", "group_size", (F.col("row") == F.col("keep_row")).alias("kept"), "digest"
    )
    return alone.unionByName(met).select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


def deduplicate(docs: DataFrame, most: int | None = None) -> DataFrame:
    """``docs`` with one row of each text, that with the smallest doc_id (a null one last); columns unchanged.

    Rows are chosen on slim (digest, id) rows. The keys (digest, id) of those that go, which no hot
    text shares, leave by an anti join: broadcast if they are few, else only suspects shuffle for
    it (with a filter too large to broadcast, all rows do). Of rows that tie on text and doc_id
    one stays.
    """
    names = docs.columns
    digest_name, id_name, drop_digest, drop_id = unused(names, "__digest", "__id", "__drop_digest", "__drop_id")
    digest = F.unhex(F.sha2(normalised(text_or_empty()), 256))
    slim = written(docs.select(F.col("doc_id").alias("id"), digest.alias("digest")).withColumn("row", F.monotonically_increasing_id()))
    n = slim.count()
    log_bits = _log_bits(n)
    words = written(repeated_bits(slim, log_bits))
    n_words = words.count()
    suspects = written(probed(slim, words, n_words, log_bits, most).where("suspect").select("digest", "id"))
    order = F.struct(F.col("id").isNull().alias("none"), F.col("id").alias("id"))
    groups = suspects.groupBy("digest").agg(F.min(order).alias("first"), F.count(F.lit(1)).alias("group_size")).where("group_size > 1")
    groups = written(groups.select("digest", F.col("first.id").alias("first_id"), F.lit(True).alias("again"), "group_size"))
    met = attach(suspects, groups, "digest", n).where("again")
    keys = written(met.groupBy("digest", "id", F.col("id").eqNullSafe(F.col("first_id")).alias("stays")).agg(F.count(F.lit(1)).alias("n")))
    drops = keys.where(~F.col("stays")).select(F.col("digest").alias(drop_digest), F.col("id").alias(drop_id))
    ties = keys.where(F.col("stays") & (F.col("n") > 1)).select(F.col("digest").alias(drop_digest), F.col("id").alias(drop_id))
    full = docs.withColumns({digest_name: digest, id_name: F.col("doc_id")})
    same = (F.col(digest_name) == F.col(drop_digest)) & F.col(id_name).eqNullSafe(F.col(drop_id))
    few = drops.count() <= (BROADCAST_ROWS if most is None else most)
    if few:
        kept = full.join(F.broadcast(drops), same, "left_anti")
    elif n_words <= (BROADCAST_ROWS if most is None else most):
        marked = _marked(full, digest_name, words, n_words, log_bits, most)
        kept = marked.where(~F.col("suspect")).drop("suspect").unionByName(marked.where("suspect").drop("suspect").join(drops, same, "left_anti"))
    else:
        kept = full.join(drops, same, "left_anti")
    if ties.limit(1).count() == 0:
        return kept.select(*names)
    side = F.broadcast(ties) if ties.count() <= BROADCAST_ROWS else ties
    once = kept.join(side, same, "left_semi").dropDuplicates([digest_name, id_name])
    return kept.join(side, same, "left_anti").unionByName(once).select(*names)


def _marked(full: DataFrame, digest_name: str, words: DataFrame, n_words: int, log_bits: int, most: int | None) -> DataFrame:
    """``full`` plus ``suspect`` by a filter that is broadcast."""
    inner = full.select(F.struct(*full.columns).alias("all"), F.col(digest_name).alias("digest"))
    return probed(inner, words, n_words, log_bits, most).select("all.*", "suspect")


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(documents(spark, sf_dir))


ORACLE = {
    "op4_exact_dedup": r"""
WITH t AS (
  SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS norm FROM documents
)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = min(doc_id) OVER w AS kept, sha256(norm) AS text_sha256
FROM t WINDOW w AS (PARTITION BY norm)
"""
}
