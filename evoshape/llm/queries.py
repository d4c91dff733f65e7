"""One query per operator with production parameters, over whole tables. Each gets its rows through its operator."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from evoshape.llm import url_filter


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _vocab(name: str) -> str:
    from evoshape import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.bpe import token_digests

    return token_digests(_read(spark, sf_dir, "documents"), _vocab("word_bpe_49k.json"))


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.sharding import shard_rows

    return shard_rows(_read(spark, sf_dir, "documents"), n_shards=24)


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.packing import pack_documents

    return pack_documents(_read(spark, sf_dir, "documents"), _vocab("byte_bpe_50k.json"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.exact_dedup import duplicate_groups

    return duplicate_groups(_read(spark, sf_dir, "documents"))


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.substring_dedup import removed_windows

    return removed_windows(_read(spark, sf_dir, "documents"), k=20).drop("kept")


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.quality import score_documents

    return score_documents(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"), threshold=0.3)


# The contract's rules: host, path, verdict.
URL_RULES = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block")]


def op6_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.url_filter import judge

    return judge(_read(spark, sf_dir, "pages"), URL_RULES)


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.pii import find_spans

    return find_spans(_read(spark, sf_dir, "documents"))


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.jaccard_join import link_components

    return link_components(_read(spark, sf_dir, "documents"))


def op10_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evoshape.llm.nearest import nearest

    return nearest(_read(spark, sf_dir, "embeddings"), every=100, k=10)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_bpe": op1_bpe,
    "op2_substring_dedup": op2_substring_dedup,
    "op3_quality": op3_quality,
    "op4_sharding": op4_sharding,
    "op5_packing": op5_packing,
    "op6_url_filter": op6_url_filter,
    "op7_pii": op7_pii,
    "op8_exact_dedup": op8_exact_dedup,
    "op9_jaccard_join": op9_jaccard_join,
    "op10_nearest": op10_nearest,
}

_LOWERED = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

ORACLE: dict[str, str] = {
    "op6_url_filter": url_filter.oracle(URL_RULES),
    "op8_exact_dedup": f"""
SELECT doc_id,
       max(doc_id) OVER g AS keep_id,
       count(*) OVER g AS group_size,
       doc_id = max(doc_id) OVER g AS kept,
       sha256({_LOWERED}) AS text_sha256
FROM documents
WINDOW g AS (PARTITION BY {_LOWERED})
""",
}
