"""Exact duplicates by progressive refinement: length, then prefix hash, then full hash.

DataFrame expressions only.  A text's full hash is computed for grouping only if
another text shares both its length and its prefix hash.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, fresh, materialise, text_or_empty


def duplicate_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix_chars: int = 256) -> DataFrame:
    """(text_sha256, keep_id, group_size, keep_rows) of every text held by two rows or more; keep_rows
    counts the rows with the id that stays, more than one only where rows repeat an id and a text.

    Texts are equal when identical after lower-casing A-Z; null counts as empty.
    Only keys move in the first two refinements; the text of a row is read again
    and hashed in full only if its length and head occur twice.  Every count is
    combined before its shuffle, and the surviving keys are written out so that
    each join has a plain shuffle on both sides, which adaptive execution can split
    where one key is hot.  Of repeated ids the result has one group like any other."""
    text = F.col("_text")
    rows = docs.select(F.col(id_col).cast("bigint").alias("_id"), text_or_empty(text_col).alias("_text")).withColumn("_len", F.octet_length("_text"))
    head = F.xxhash64("_len", ascii_lower(F.substring(text, 1, prefix_chars)))
    lengths = materialise(rows.groupBy("_len").agg(F.count(F.lit(1)).alias("_n")).filter("_n > 1").select("_len"), "lengths")
    by_length = rows.select("_len", head.alias("_head")).join(lengths, "_len", "left_semi")
    heads = materialise(by_length.groupBy("_head").agg(F.count(F.lit(1)).alias("_n")).filter("_n > 1").select("_head"), "heads")
    by_head = rows.select("_id", "_text", head.alias("_head")).join(heads, "_head", "left_semi")
    full = by_head.select("_id", F.sha2(ascii_lower(text).cast("binary"), 256).alias("text_sha256"))
    per_id = full.groupBy("text_sha256", "_id").agg(F.count(F.lit(1)).alias("_n"))
    keep = F.coalesce("_id", F.lit(-(1 << 63)))  # a null id stays only where a text has no other
    return per_id.groupBy("text_sha256").agg(F.max("_id").alias("keep_id"), F.sum("_n").alias("group_size"), F.max_by("_n", keep).alias("keep_rows")).filter("group_size > 1")


def distinct_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns, that stay: of equal texts the row with the largest id, once.

    Rows that repeat both id and text are one document: one of them stays, whichever; a null id is
    the smallest."""
    sha, keep, rows = (fresh(docs, c) for c in ("_sha", "_keep", "_rows"))
    groups = duplicate_groups(docs, id_col, text_col).select(F.col("text_sha256").alias(sha), F.col("keep_id").alias(keep), F.col("keep_rows").alias(rows))
    groups = materialise(groups, "groups")
    marked = docs.withColumn(sha, F.sha2(ascii_lower(text_or_empty(text_col)).cast("binary"), 256)).join(groups, sha, "left")
    stays = marked.filter(F.col(rows).isNull() | F.col(id_col).eqNullSafe(F.col(keep)))
    if groups.filter(F.col(rows) > 1).isEmpty():
        return stays.select(*docs.columns)
    again = stays.filter(F.col(rows) > 1).dropDuplicates([sha])
    return stays.filter(F.coalesce(rows, F.lit(1)) == 1).unionByName(again).select(*docs.columns)


def exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix_chars: int = 256) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    The largest doc_id of each group of equal texts stays.  If rows repeat an id
    as well as the text, all rows with the staying id have kept = true."""
    groups = materialise(duplicate_groups(docs, id_col, text_col, prefix_chars), "groups")
    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.sha2(ascii_lower(text_or_empty(text_col)).cast("binary"), 256).alias("text_sha256"))
    out = rows.join(groups, "text_sha256", "left")
    keep = F.coalesce("keep_id", "doc_id")
    return out.select("doc_id", keep.alias("keep_id"), F.coalesce("group_size", F.lit(1)).cast("bigint").alias("group_size"), (keep.eqNullSafe(F.col("doc_id"))).alias("kept"), "text_sha256")
