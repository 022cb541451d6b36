"""The inverted baseline: single-pass runs, merges of several kinds, and blocks regrouped from it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import materialise
from . import splitters
from .vocabulary import word_id

LIST = ["word", "run_id", "doc_id", "tf", "positions"]


def run_lists(occ_runs: DataFrame) -> DataFrame:
    """(word, run_id, doc_id, tf, positions): the lists of each run, sorted by word within it."""
    lists = occ_runs.groupBy("run_id", "word", "doc_id").agg(F.count(F.lit(1)).alias("tf"), F.array_sort(F.collect_list("pos")).alias("positions"))
    return lists.select(*LIST).repartition("run_id").sortWithinPartitions("run_id", "word", "doc_id")


def merge(lists: DataFrame, how: str = "nway", fan: int = 10, rounds: int | None = None) -> DataFrame:
    """(word, doc_id, tf, positions) of run lists, merged.

    nway: all runs at once, by hash of the word.  partitioned: by ranges of words, so the
    result is one sorted file sequence.  tiered: ``fan`` runs at a time, in rounds, each
    written."""
    if how == "partitioned":
        out = lists.repartitionByRange("word").sortWithinPartitions("word", "doc_id")
    elif how == "tiered":
        now, left = lists, rounds
        if left is None:
            most = lists.agg(F.coalesce(F.max("run_id"), F.lit(0))).first()[0]
            left = 1
            while fan**left <= most:
                left += 1
        for _ in range(left):
            now = now.withColumn("run_id", F.floor(F.col("run_id") / fan).cast("int"))
            now = materialise(now.repartition("run_id").sortWithinPartitions("run_id", "word", "doc_id"), "tier")
        out = now
    else:
        out = lists.repartition("word").sortWithinPartitions("word", "doc_id")
    return out.select("word", "doc_id", "tf", "positions")


def blocks_from(lists: DataFrame, boundaries: DataFrame, ids: str = "hash60") -> DataFrame:
    """Postings (block_id, doc_id, pos, word_id) regrouped from inverted lists: the older,
    two-step way to a block index."""
    rows = lists.select("word", "doc_id", F.explode("positions").alias("pos"))
    out = splitters.assign_by_search(rows, boundaries).select("block_id", "doc_id", "pos", word_id(ids).alias("word_id"))
    return out.repartition("block_id").sortWithinPartitions("block_id", "doc_id", "pos")


def scan(docs_words: DataFrame, word: str) -> DataFrame:
    """No index: documents (doc_id, w ARRAY) that hold a word."""
    return docs_words.filter(F.array_contains("w", word)).select("doc_id")
