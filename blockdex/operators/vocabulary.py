"""Vocabularies: frequencies, word ids, stop words, bounded and merged vocabularies."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import hash60
from ..scratch import materialise, running_total


def frequencies(occ: DataFrame) -> DataFrame:
    """(word, cf, df): occurrences and documents of each word.

    The (word, document) counts are combined before each of two shuffles, so no distinct
    set is held and a word in every document is no hot task."""
    per_doc = occ.groupBy("word", "doc_id").agg(F.count(F.lit(1)).alias("tf"))
    return per_doc.groupBy("word").agg(F.sum("tf").alias("cf"), F.count(F.lit(1)).alias("df"))


def stop_words(vocab: DataFrame, top: int) -> DataFrame:
    """The ``top`` most frequent words, ties by word."""
    return vocab.orderBy(F.desc("cf"), "word").limit(top)


def without_words(occ: DataFrame, stop: DataFrame) -> DataFrame:
    return occ.join(stop.select("word"), "word", "left_anti")


def word_id(how: str = "hash60", word: str | Column = "word") -> Column:
    """Stateless ids: no dictionary, no join.  hash64 is Spark's own, hash60 is portable."""
    w = F.col(word) if isinstance(word, str) else word
    return F.xxhash64(w) if how == "hash64" else hash60(w)


def dense_ids(vocab: DataFrame) -> DataFrame:
    """``vocab`` with word_id 0, 1, ... in word order, by range partitions and their totals."""
    return running_total(vocab.withColumn("_one", F.lit(1).cast("bigint")), ["word"], "_one", "word_id").withColumn("word_id", F.col("word_id") - 1).drop("_one")


def collisions(vocab: DataFrame, id_col: str = "word_id") -> DataFrame:
    """(word_id, words) of ids that more than one word has."""
    return vocab.groupBy(id_col).agg(F.count(F.lit(1)).alias("words")).filter("words > 1")


def merge_fragments(fragments: list[DataFrame]) -> DataFrame:
    """One vocabulary of several: frequencies added (fragments of disjoint documents)."""
    whole = fragments[0].select("word", "cf", "df")
    for f in fragments[1:]:
        whole = whole.unionByName(f.select("word", "cf", "df"))
    return whole.groupBy("word").agg(F.sum("cf").alias("cf"), F.sum("df").alias("df"))


def split_ratio(occ: DataFrame, parts: int) -> DataFrame:
    """How much larger the vocabularies of ``parts`` document shares are, summed, than the whole one."""
    both = occ.select(F.pmod("doc_id", F.lit(parts)).alias("part"), "word").distinct()
    per_word = both.groupBy("word").agg(F.count(F.lit(1)).alias("n"))
    return per_word.agg(F.sum("n").alias("split_words"), F.count(F.lit(1)).alias("whole_words")).withColumn("ratio", F.round(F.col("split_words") / F.col("whole_words"), 6))


def write_vocabulary(vocab: DataFrame, path: str, codec: str = "zstd") -> None:
    """A vocabulary file of its own, in word order, compressed: zstd, or gzip."""
    vocab.repartitionByRange("word").sortWithinPartitions("word").write.mode("overwrite").option("compression", codec).parquet(path)


def bounded(per_run: DataFrame, runs: int, limit: int, spill_share: float = 0.1) -> tuple[DataFrame, DataFrame, list[dict]]:
    """A vocabulary that holds at most ``limit`` words in memory between runs.

    ``per_run`` has (run_id, word, cf).  A run gives each word it does not hold a new id;
    after it, if too many words are held, the rarest are spilled down to (1 - spill_share)
    of the limit.  A spilled word seen again gets a fresh id, which the read of the spill at the
    end of the run sets back to the first.  Returns (word, word_id), the ids as the runs gave them
    (run_id, word, given_id, word_id) - ``repaired`` sets postings right with them - and a ledger of one
    row a run.  The loop runs over runs; its tables are written each time."""
    spark = per_run.sparkSession
    known = spark.createDataFrame([], "word string, word_id bigint, cf bigint, held boolean")
    given, ledger, next_id = None, [], 0
    for run in range(runs):
        began = time.perf_counter()
        now = per_run.filter(F.col("run_id") == run).groupBy("word").agg(F.sum("cf").alias("new_cf"))
        both = materialise(known.join(now, "word", "full_outer"), "bounded")
        unknown = F.expr("new_cf is not null and not coalesce(held, false)")
        fresh = running_total(both.filter(unknown).select("word", F.lit(1).cast("bigint").alias("one")), ["word"], "one", "place").select("word", (F.lit(next_id) + F.col("place") - 1).alias("fresh_id"))
        counts = both.agg(F.count_if(F.expr("word_id is null")).alias("new"), F.count_if(F.expr("not held and new_cf is not null")).alias("repaired"), F.count_if(F.expr("not held")).alias("reread")).first()
        merged = both.join(fresh, "word", "left").select("word", F.coalesce("word_id", "fresh_id").alias("word_id"), F.coalesce("fresh_id", "word_id").alias("given_id"), F.col("new_cf").isNotNull().alias("seen"), (F.coalesce("cf", F.lit(0)) + F.coalesce("new_cf", F.lit(0))).alias("cf"), (F.col("new_cf").isNotNull() | F.coalesce("held", F.lit(False))).alias("held"))
        merged = materialise(merged, "bounded")
        mine = merged.filter("seen").select(F.lit(run).alias("run_id"), "word", "given_id", "word_id")
        given = mine if given is None else given.unionByName(mine)
        next_id += counts["new"] + counts["repaired"]
        merged = merged.select("word", "word_id", "cf", "held")
        held = merged.filter("held").count()
        if held > limit:
            keep = merged.filter("held").orderBy(F.desc("cf"), "word").limit(int(limit * (1 - spill_share))).select(F.col("word").alias("kept_word"))
            merged = materialise(merged.join(keep, merged.word == keep.kept_word, "left").select("word", "word_id", "cf", F.col("kept_word").isNotNull().alias("held")), "bounded")
        ledger.append({"run_id": run, "new_ids": counts["new"], "repaired_ids": counts["repaired"], "reread_words": counts["reread"], "held_before_spill": held, "seconds": round(time.perf_counter() - began, 3)})
        known = merged
    return known.select("word", "word_id"), given, ledger


def repaired(postings: DataFrame, given: DataFrame) -> DataFrame:
    """Postings (run_id, word_id as given in the run, other columns) with each word's first id."""
    wrong = given.filter("given_id <> word_id").select("run_id", F.col("given_id").alias("_given"), F.col("word_id").alias("_first"))
    rows = postings.join(wrong, (postings.run_id == wrong.run_id) & (postings.word_id == wrong["_given"]), "left").drop(wrong.run_id)
    return rows.withColumn("word_id", F.coalesce("_first", "word_id")).drop("_given", "_first")
