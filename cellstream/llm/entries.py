"""Queries of the driver contract for this subpackage, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from cellstream import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship
from . import context_tree, encoding, fingerprints, langid, licenses, neardup, oracles, packing, quality, sharding, urls
from .storage import table

#: The rule list that the page contract names.
URL_RULES = [("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/")]


def op1_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), "doc_id", "text", _tokenizer_assets.path("word_bpe_49k.json"), 2048)


def op2_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"), "doc_id", "text", similarity=0.8)


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify_languages(table(spark, sf_dir, "documents"), "doc_id", "text", "lang", per_label=60)


def op4_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = sharding.shard_documents(table(spark, sf_dir, "documents"), "doc_id", "text", 8)
    return out.withColumns({"law": F.lit("bytes"), "grown_shard": F.lit(None).cast("int")})


def op5_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = [urls.parse_rule(*r) for r in URL_RULES]
    return urls.filter_pages(table(spark, sf_dir, "pages"), "page_id", "url", "html", rules)


def op6_encode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoding.encode_column(table(spark, sf_dir, "documents"), "doc_id", "text", _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op7_license(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents have no paths of their own: the source is the top directory, a thousand ids share one below it."""
    path = F.concat_ws("/", "source", F.expr("doc_id div 1000").cast("string"), F.concat(F.col("doc_id").cast("string"), F.lit(".txt")))
    return licenses.scan_licenses(table(spark, sf_dir, "documents"), "doc_id", "text", path)


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality.judge_quality(table(spark, sf_dir, "documents"), "doc_id", "text", "lang")
    return out.withColumns({c: F.round(c, 6) for c in ("class_distance", "word_distance")})


def op9_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprint_documents(table(spark, sf_dir, "documents"), "doc_id", "text")


def op10_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return context_tree.score_texts(table(spark, sf_dir, "documents"), "doc_id", "text")


def _shipping(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return query(spark, sf_dir)

    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {"op1_pack": op1_pack, "op2_neardup": op2_neardup, "op3_language": op3_language, "op4_shard": op4_shard, "op5_urls": op5_urls, "op6_encode": op6_encode, "op7_license": op7_license, "op8_quality": op8_quality, "op9_fingerprint": op9_fingerprint, "op10_score": op10_score}
    return {name: _shipping(f) for name, f in found.items()}


def oracle_sql() -> dict[str, str]:
    return {"op4_shard": oracles.SHARD, "op5_urls": oracles.URLS, "op8_quality": oracles.QUALITY}
