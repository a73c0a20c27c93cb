"""The registered queries of the text operators, and their SQL where SQL can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents


def _vocabulary(name: str) -> str:
    from bsprefine import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack

    return pack(documents(spark, sf_dir), _vocabulary("word_bpe_49k.json"))


def op2_addressable_codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .addressable import write_and_read

    return write_and_read(documents(spark, sf_dir), _vocabulary("word_bpe_49k.json"))


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bsprefine import _tokenizer_assets

    from .bytebpe import round_trip

    return round_trip(documents(spark, sf_dir), _vocabulary("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bsprefine import _tokenizer_assets

    from .bytebpe import count_by_section

    return count_by_section(documents(spark, sf_dir), _vocabulary("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op5_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pii import KINDS, find, listed

    found = find(documents(spark, sf_dir))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *map(count, KINDS), F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"))


def op6_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .neardup import classes

    return classes(documents(spark, sf_dir))


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import judge

    fields = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "failed_rules")
    judged = judge(documents(spark, sf_dir).select("doc_id", "text"))
    return judged.select("doc_id", *[f"_q.{x}" for x in fields[:-1]], F.array_join("_q.failed_rules", ",").alias("failed_rules"))


def op8_syncmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .syncmers import fingerprints

    return fingerprints(documents(spark, sf_dir))


def op9_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substrings import deduplicate

    return deduplicate(documents(spark, sf_dir))


def op10_brown_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .brown import score

    return score(documents(spark, sf_dir))


QUERIES = {f.__name__: f for f in (op1_packing, op2_addressable_codes, op3_byte_bpe, op4_token_counts, op5_personal_data, op6_minhash, op7_quality, op8_syncmers, op9_substrings, op10_brown_scoring)}

SQL: dict[str, str] = {}
