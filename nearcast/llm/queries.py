"""The queries and oracle SQL of this subpackage, for ``__spark_entry__.py``."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from nearcast.llm import exact_dedup, jaccard_join, language_id, licenses, media, packing, sentencepiece_codec, sharding, suffix_dedup, toxicity

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_language_id": language_id.op1_language_id,
    "op2_toxicity": toxicity.op2_toxicity,
    "op3_media": media.op3_media,
    "op4_exact_dedup": exact_dedup.op4_exact_dedup,
    "op5_packing": packing.op5_packing,
    "op6_sharding": sharding.op6_sharding,
    "op8_jaccard_join": jaccard_join.op8_jaccard_join,
    "op9_sentencepiece": sentencepiece_codec.op9_sentencepiece,
    "op10_suffix_dedup": suffix_dedup.op10_suffix_dedup,
    "op7_licenses": licenses.op7_licenses,
}
ORACLE: dict[str, str] = {**exact_dedup.ORACLE, **licenses.ORACLE}
