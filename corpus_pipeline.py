"""A training-data pipeline over ``documents``: each stage takes what its predecessor kept.

quality rules -> exact dedup -> near-duplicate groups -> personal data -> packing. All stages but the last
return the columns of ``documents``; their decisions take effect.

All stages take null texts as empty, texts of any length, rows without an id and rows that repeat one, and give an empty
result for an empty table. Columns of documents besides doc_id and text pass through whatever their names, but those that
begin with an underscore, which the stages use themselves.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.llm.common import remove, shared_dir, table
from fairseed.llm.exact_dedup import exact_dedup, normalised
from fairseed.llm.ngram_join import Rule, keep_one
from fairseed.llm.packing import pack
from fairseed.llm.pii import redact
from fairseed.llm.quality_rules import apply_rules, train


def _keyed(docs: DataFrame, sha: Column) -> DataFrame:
    """Add ``_key``, which is never null: the id, or none, and the hash of the text."""
    return docs.withColumn("_key", _key(F.col("doc_id"), sha))


def _key(doc_id: Column, sha: Column) -> Column:
    return F.concat_ws(":", F.coalesce(doc_id.cast("string"), F.lit("none")), sha)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go. The verdict is on the text: rows without an id are judged like
    others, rows that repeat an id each by their own text, and rows that repeat id and text have the same result.
    Null and empty texts have too few words and go."""
    keyed = _keyed(docs, F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256))
    model = train(docs, table(spark, sf_dir, "labels"))
    verdict = apply_rules(keyed.select(F.col("_key").alias("doc_id"), "text"), model).where("kept").select(F.col("doc_id").alias("_key")).distinct()
    return keyed.join(verdict, "_key", "left_semi").select(docs.columns)


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts one row with the largest doc_id stays; no id counts as the smallest. Of rows that repeat both
    the id and the text the first in the order of all columns stays; other texts with the same id are other documents.
    All null and empty texts are equal."""
    kept = exact_dedup(docs).where("kept").select(_key(F.col("doc_id"), F.col("text_sha256")).alias("_key")).distinct()
    keyed = _keyed(docs, F.sha2(normalised(F.col("text")).cast("binary"), 256))
    one = keyed.join(kept, "_key", "left_semi").groupBy("_key").agg(F.min(F.struct(*docs.columns)).alias("_row"))
    return one.select(*[F.col("_row")[c].alias(c) for c in docs.columns])


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents whose sets of five-word runs are linked by similarities of 0.8 or more the one with the smallest
    doc_id stays, with all rows of that id. Texts without words are linked with nothing and stay. Rows without an id
    are only linked with equal sets of runs; such a group stays, whose rows have no id to be told apart by."""
    return keep_one(docs, Rule(words=5, num=80)).select(docs.columns)


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data is replaced by the name of its kind. Every row stays; null texts stay null."""
    return redact(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces in sequences of at most 1024 tokens, with their ids. A null or empty text has one piece, its end."""
    from fairseed import _tokenizer_assets

    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), ids=True)


STAGES = [("quality_rules", quality_stage), ("exact_dedup", exact_stage), ("near_duplicates", near_stage), ("pii", pii_stage), ("packing", packing_stage)]

#: Trained models and tokenizers have no SQL form; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order; what a stage returns is written to the shared folder and read again by the next. The folder
    of a stage goes once the next one is written; that of the last holds the result and is the caller's."""
    docs, before = table(spark, sf_dir, "documents"), []
    for name, stage in STAGES:
        path = f"{shared_dir(spark)}/pipeline-{name}-{uuid.uuid4().hex}"
        stage(spark, docs, sf_dir).write.parquet(path)
        remove(spark, *before)
        docs, before = spark.read.parquet(path), [path]
    return docs
