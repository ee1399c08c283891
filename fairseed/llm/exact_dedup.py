"""Exact duplicates by content-defined chunk recipes. Built-in functions only.

Texts are equal when they agree after lower-casing A-Z. A first pass over the documents keeps a
row of fixed size for each: id, byte length, two hashes. Only documents that share length and
hash with another one go on; their texts are cut at content-defined points, each chunk becomes a
verified identifier (hash, length and the rank of its text among the texts with that hash), and two
documents are equal when their ordered lists of identifiers are. A long text moves at most once.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fairseed.llm.common import LOWER, UPPER, cut

#: A chunk ends at the first sentence or line end after CHUNK_MIN characters, or at CHUNK_MAX.
CHUNK_MIN, CHUNK_MAX = 256, 4096


def normalised(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)


def chunks(text: Column, least: int = CHUNK_MIN, most: int = CHUNK_MAX) -> Column:
    """The text cut into chunks whose concatenation is the text; an empty text has none."""
    return F.regexp_extract_all(text, F.lit(rf"(?s).{{{least - 1},{most - 1}}}?(?:[.!?\n]|\z)|.{{1,{most}}}"), F.lit(0))


def chunk_recipes(texts: DataFrame) -> DataFrame:
    """(doc_id, _text) to (doc_id, recipe), the ordered identifiers of the chunks as one string.

    Chunks with the same hash and length get different ranks if their texts differ, so equal
    identifiers mean equal texts. Empty texts have the empty recipe."""
    rows = texts.select("doc_id", F.posexplode_outer(chunks(F.col("_text"))).alias("_pos", "_chunk")).select(
        "doc_id", "_pos", "_chunk", F.xxhash64("_chunk").alias("_h"), F.octet_length("_chunk").alias("_n")
    )
    distinct = rows.where(F.col("_chunk").isNotNull()).groupBy("_h", "_n", "_chunk").agg(F.lit(1).alias("_one"))
    clash = distinct.groupBy("_h", "_n").agg(F.count("*").alias("_texts")).where("_texts > 1")
    ranked = (
        distinct.join(clash, ["_h", "_n"], "left_semi")
        .select("_h", "_n", "_chunk", F.row_number().over(Window.partitionBy("_h", "_n").orderBy("_chunk")).alias("_rank"))
    )
    known = rows.join(ranked, ["_h", "_n", "_chunk"], "left")
    part = F.struct("_pos", F.concat_ws(".", F.hex("_h"), "_n", F.coalesce("_rank", F.lit(1))).alias("id"))
    return known.groupBy("doc_id").agg(F.array_join(F.transform(F.sort_array(F.collect_set(part)), lambda p: p["id"]), " ").alias("recipe"))


def exact_dedup(docs: DataFrame) -> DataFrame:
    """Return doc_id, keep_id, group_size, kept, text_sha256 for every row of ``docs(doc_id, text)``.

    Null texts count as empty, and all empty texts are equal. Of equal texts the row with the
    largest doc_id stays. Rows that repeat a doc_id with equal text count as rows of the group and
    have the same result; a null doc_id is the smallest. An empty table gives an empty result.
    Other columns are ignored, whatever their names."""
    text = normalised(F.col("text"))
    facts = cut(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.sha2(text.cast("binary"), 256).alias("text_sha256"), F.xxhash64(text).alias("_h"), F.octet_length(text).alias("_n")))
    # A table of its own, so that the rows of a large group of copies can be split where they meet it.
    shared = cut(facts.groupBy("_h", "_n").agg(F.count("*").alias("_rows")).where("_rows > 1").select("_h", "_n"))
    near = facts.join(shared, ["_h", "_n"], "left_semi").select(F.col("doc_id").alias("_id")).distinct()
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("_text")).join(near, F.col("doc_id").eqNullSafe(F.col("_id")), "left_semi")
    # A row is known by its id and the hash of its text, so rows that repeat an id are told apart, and rows that agree in both are one.
    recipes = cut(chunk_recipes(texts.select(F.struct("doc_id", F.sha2(F.col("_text").cast("binary"), 256).alias("sha")).alias("doc_id"), "_text")))
    weight = facts.groupBy("doc_id", "text_sha256").agg(F.count("*").alias("_copies"))
    member = recipes.select(F.col("doc_id.doc_id").alias("doc_id"), F.col("doc_id.sha").alias("text_sha256"), "recipe")
    member = member.join(weight.withColumnsRenamed({"doc_id": "_id", "text_sha256": "_sha"}), F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("text_sha256") == F.col("_sha"))).drop("_id", "_sha")
    groups = member.groupBy("recipe").agg(F.max("doc_id").alias("keep_id"), F.sum("_copies").alias("group_size"))
    found = member.join(groups, "recipe").select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_sha"), "keep_id", "group_size")
    out = facts.join(found, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("text_sha256") == F.col("_sha")), "left")
    keep = F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id"))
    return out.select("doc_id", keep.alias("keep_id"), F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"), F.col("doc_id").eqNullSafe(keep).alias("kept"), "text_sha256")
