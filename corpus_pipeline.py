"""Corpus preparation: language, quality, near-duplicates, packing; counted as part of ``cellstream.llm``.

Every stage takes (spark, docs, sf_dir) and reads all that its predecessor kept; stages
but the last return the columns of documents.
"""

from __future__ import annotations

from cellstream import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellstream.llm import langid, neardup, packing, quality
from cellstream.llm.storage import table, written
from cellstream.shipping import ship

#: A text goes if the most probable language has less than this mean probability.
LEAST_SCORE = 0.5


def _named(docs: DataFrame) -> tuple[DataFrame, str]:
    """``docs`` with a column that names every row: doc_id where it does, else a number of its own in a written copy."""
    rows, named, ids = docs.agg(F.count(F.lit(1)), F.count("doc_id"), F.countDistinct("doc_id")).first()
    if rows == named == ids:
        return docs, "doc_id"
    name = "_row" + "_" * max(map(len, docs.columns))
    return written(docs.withColumn(name, F.monotonically_increasing_id()), "rows"), name


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts without a letter and texts of no language the labels know; one pass over the rows."""
    ship(spark)
    return langid.keep_texts(docs, "text", langid.fit(docs, "doc_id", "text", "lang"), LEAST_SCORE)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts that the quality rules do not keep; the rows go through the rules with their counts."""
    ship(spark)
    return quality.judge_quality(docs, "doc_id", "text", "lang", carry=True).filter("kept").select("row.*")


def neardup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of every class of near copies, that with the least id where ids are unique."""
    ship(spark)
    rows, name = _named(docs)
    kept = neardup.near_duplicates(rows, name, "text", similarity=0.8).filter("keep").select(name)
    return rows.join(kept, name, "left_semi").select(*docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Places every token of the documents in sequences of at most 2048."""
    ship(spark)
    return packing.pack_documents(docs, "doc_id", "text", _tokenizer_assets.path("word_bpe_49k.json"), 2048)


STAGES = [("language", language_stage), ("quality", quality_stage), ("neardup", neardup_stage), ("packing", packing_stage)]

#: SQL expresses neither the field nor the packing; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
