"""Queries over the given tables, one for each operator."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.llm.common import held_out, table


def _docs(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents")


def op1_quality_gam(spark: SparkSession, d: str) -> DataFrame:
    from fairseed.llm.quality_gam import quality

    return quality(_docs(spark, d), table(spark, d, "labels")).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def op2_packing(spark: SparkSession, d: str) -> DataFrame:
    from fairseed import _tokenizer_assets
    from fairseed.llm.packing import pack

    return pack(_docs(spark, d), _tokenizer_assets.path("byte_bpe_50k.json"))


def op3_suffix_dedup(spark: SparkSession, d: str) -> DataFrame:
    from fairseed.llm.suffix_dedup import digests

    return digests(_docs(spark, d))


def op4_ngram_join(spark: SparkSession, d: str) -> DataFrame:
    from fairseed.llm.ngram_join import Rule, similar_groups

    return similar_groups(_docs(spark, d), Rule(words=4, num=85))


def op5_quality_rules(spark: SparkSession, d: str) -> DataFrame:
    from fairseed.llm.quality_rules import quality_rules

    return quality_rules(_docs(spark, d), table(spark, d, "labels"))


def op6_bpe(spark: SparkSession, d: str) -> DataFrame:
    from fairseed import _tokenizer_assets
    from fairseed.llm.bpe import encode_digests

    return encode_digests(_docs(spark, d), _tokenizer_assets.path("word_bpe_49k.json"))


def op7_toxicity(spark: SparkSession, d: str) -> DataFrame:
    from fairseed.llm.toxicity import toxicity

    return toxicity(_docs(spark, d), table(spark, d, "labels")).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def op8_exact_dedup(spark: SparkSession, d: str) -> DataFrame:
    from fairseed.llm.exact_dedup import exact_dedup

    return exact_dedup(_docs(spark, d))


def op9_pii(spark: SparkSession, d: str) -> DataFrame:
    from fairseed.llm.pii import detect

    return detect(_docs(spark, d))


def op10_url_filter(spark: SparkSession, d: str) -> DataFrame:
    from fairseed.llm.url_filter import judge

    return judge(table(spark, d, "pages")).drop("score")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {n: f for n, f in globals().items() if n.startswith("op")}


#: DuckDB SQL for the operators that SQL expresses.
OP8_SQL = """
WITH t AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS x FROM documents),
g AS (SELECT x, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY x)
SELECT t.doc_id, g.keep_id, g.group_size, t.doc_id = g.keep_id AS kept, sha256(t.x) AS text_sha256 FROM t JOIN g ON t.x = g.x
"""


def oracle_sql() -> dict[str, str]:
    return {"op8_exact_dedup": OP8_SQL}
