"""Measures of boundaries, collections and growth."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import words


def collection_summary(docs: DataFrame, vocab: DataFrame) -> DataFrame:
    """One row: documents, bytes, occurrences, distinct words, mean occurrences a document."""
    d = docs.agg(F.count(F.lit(1)).alias("docs"), F.sum(F.octet_length("text")).cast("bigint").alias("bytes"))
    v = vocab.agg(F.sum("cf").alias("occurrences"), F.count(F.lit(1)).alias("distinct_words"), F.count_if(F.expr("cf = 1")).alias("singletons"))
    return d.crossJoin(F.broadcast(v)).withColumn("mean_occurrences", F.round(F.col("occurrences") / F.col("docs"), 6))


def block_sizes(vocab_blocks: DataFrame) -> DataFrame:
    """(block_id, words, size) from a vocabulary with block_id."""
    return vocab_blocks.groupBy("block_id").agg(F.count(F.lit(1)).alias("words"), F.sum("cf").alias("size"), F.max("cf").alias("top_cf"))


def deviation(sizes: DataFrame, k: int, n: int | None = None, without_heavy: bool = False) -> DataFrame:
    """One row: blocks, deviation in % of the ideal size n / k, largest block over ideal.

    Blocks that a single word fills to an ideal block or more may be left out: no boundary
    can split them."""
    n = n if n is not None else sizes.agg(F.sum("size")).first()[0]
    ideal = n / k
    s = sizes.filter(F.col("top_cf") < ideal) if without_heavy else sizes
    return s.agg(F.count(F.lit(1)).alias("blocks"), F.round(100 * F.sqrt(F.avg(F.pow(F.col("size") - F.lit(ideal), F.lit(2)))) / ideal, 6).alias("deviation_pct"), F.round(F.max("size") / ideal, 6).alias("max_ratio"))


def divergence(sizes: DataFrame, reference: DataFrame) -> DataFrame:
    """Relative entropy of block sizes against reference sizes, blocks compared by rank of size.

    Both sides are k rows.  Blocks that one side lacks count one posting."""
    w = Window.orderBy(F.desc("size"))
    a = sizes.select(F.row_number().over(w).alias("r"), F.col("size").alias("p"))
    b = reference.select(F.row_number().over(w).alias("r"), F.col("size").alias("q"))
    both = a.join(b, "r", "full_outer").select(F.coalesce("p", F.lit(1)).alias("p"), F.coalesce("q", F.lit(1)).alias("q"))
    tot = Window.partitionBy()
    s = both.select((F.col("p") / F.sum("p").over(tot)).alias("p"), (F.col("q") / F.sum("q").over(tot)).alias("q"))
    return s.agg(F.round(F.sum(F.col("p") * F.log(F.col("p") / F.col("q"))), 6).alias("divergence"))


def growth(per_step: DataFrame, slack: float = 2.0) -> DataFrame:
    """(step, mean_pct, sd_pct, over): growth of blocks since the base, over all blocks.

    ``per_step`` is (block_id, step, size) with step 0 the base and later steps what each
    adds; ``over`` counts blocks beyond slack times their base."""
    w = Window.partitionBy("block_id").orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    base = Window.partitionBy("block_id").orderBy("step").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    g = per_step.select("step", F.sum("size").over(w).alias("now"), F.first("size").over(base).alias("base"))
    pct = 100 * (F.col("now") - F.col("base")) / F.col("base")
    return g.filter("step > 0 and base > 0").groupBy("step").agg(F.round(F.avg(pct), 4).alias("mean_pct"), F.round(F.stddev_pop(pct), 4).alias("sd_pct"), F.count_if(F.col("now") > slack * F.col("base")).alias("over"))


def steps_of(docs: DataFrame, base: float = 0.5, steps: int = 5) -> DataFrame:
    """``docs`` with step 0 for the first share of ids and 1..steps for the rest, in id order."""
    top = docs.agg(F.coalesce(F.max("doc_id"), F.lit(0)).alias("_top"))
    at = F.col("doc_id") / (F.col("_top") + 1)
    step = F.when(at < base, 0).otherwise(F.least(F.lit(steps), F.floor((at - base) / ((1 - base) / steps)).cast("int") + 1))
    return docs.crossJoin(F.broadcast(top)).withColumn("step", step.cast("int")).drop("_top")


def token_counts(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.size(words(F.col("text"))).cast("bigint").alias("n"))
