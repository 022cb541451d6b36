"""Word ranks within blocks, code sizes, and block measures of compression.

Postings are (block_id, doc_id, pos, word_id).
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codes import gamma_bits
from ..functions.text import hash60, packed


def by_frequency(postings: DataFrame) -> DataFrame:
    """(block_id, word_id, n, rank): rank 1 is a block's most frequent word, ties by id."""
    counts = postings.groupBy("block_id", "word_id").agg(F.count(F.lit(1)).alias("n"))
    return counts.withColumn("rank", F.row_number().over(Window.partitionBy("block_id").orderBy(F.desc("n"), "word_id")))


def by_last_use(postings: DataFrame) -> DataFrame:
    """(block_id, word_id, n, rank): a word's place in the list that each use moves it to the front of.

    That place is one more than the number of words last used later, so one combinable
    maximum a word replaces the sequential list; no frequencies are sorted."""
    last = postings.groupBy("block_id", "word_id").agg(F.max(packed()).alias("last"), F.count(F.lit(1)).alias("n"))
    return last.select("block_id", "word_id", "n", F.row_number().over(Window.partitionBy("block_id").orderBy(F.desc("last"))).alias("rank"))


def by_sample_then_use(postings: DataFrame, sample: int = 64, seed: int = 42) -> DataFrame:
    """(block_id, word_id, n, rank): the words among ``sample`` sampled occurrences of a block come
    first, by frequency; the others follow by last use."""
    pick = Window.partitionBy("block_id").orderBy("h", "doc_id", "pos")
    drawn = postings.withColumn("h", hash60(str(seed), F.col("doc_id"), F.col("pos"))).withColumn("r", F.row_number().over(pick)).filter(F.col("r") <= sample)
    seen = drawn.select("block_id", "word_id").distinct().withColumn("seen", F.lit(1))
    per = postings.groupBy("block_id", "word_id").agg(F.max(packed()).alias("last"), F.count(F.lit(1)).alias("n"))
    both = per.join(seen, ["block_id", "word_id"], "left").withColumn("late", F.when(F.col("seen").isNull(), 1).otherwise(0))
    order = Window.partitionBy("block_id").orderBy("late", F.when(F.col("late") == 0, -F.col("n")).otherwise(-F.col("last")), "word_id")
    return both.select("block_id", "word_id", "n", F.row_number().over(order).alias("rank"))


class _Recency:
    """Places of words in a move-to-front list, by a Fenwick tree over the times of their last uses."""

    def __init__(self, size: int):
        self.tree, self.size = [0] * (size + 1), size

    def add(self, at: int, n: int) -> None:
        at += 1
        while at <= self.size:
            self.tree[at] += n
            at += at & -at

    def upto(self, at: int) -> int:
        """Uses at times 0..at."""
        at, n = at + 1, 0
        while at:
            n += self.tree[at]
            at -= at & -at
        return n


def _scan(words: list[int], before: list[int]) -> list[int]:
    """Rank of each use in ``words``; ``before`` are the words used earlier, the last one last."""
    last = {w: k for k, w in enumerate(before)}
    tree = _Recency(len(before) + len(words))
    for k in range(len(before)):
        tree.add(k, 1)
    out, at = [], len(before)
    for w in words:
        seen = last.get(w)
        if seen is None:
            out.append(len(last) + 1)
        else:
            out.append(len(last) - tree.upto(seen) + 1)
            tree.add(seen, -1)
        last[w] = at
        tree.add(at, 1)
        at += 1
    return out


def adaptive(postings: DataFrame, docs_per_stretch: int = 100_000) -> DataFrame:
    """(block_id, doc_id, pos, word_id, rank): place of each occurrence's word when it is used; new words
    take the next place.

    A block is read in stretches of documents, each by one task: what a stretch must know of those before it is
    when each word was last used, which is one row a word and comes from a combinable maximum.  Within a
    stretch a tree over last uses gives each rank in logarithmic time."""
    p = postings.select("block_id", "doc_id", "pos", "word_id", packed().alias("seq"), F.floor(F.col("doc_id") / docs_per_stretch).alias("stretch"))
    ends = p.groupBy(F.col("block_id").alias("b"), F.col("stretch").alias("of"), F.col("word_id").alias("w")).agg(F.max("seq").alias("last"))
    stretches = p.select(F.col("block_id").alias("sb"), F.col("stretch").alias("s")).distinct()
    state = ends.join(stretches, (F.col("b") == F.col("sb")) & (F.col("of") < F.col("s"))).groupBy("b", "s", "w").agg(F.max("last").alias("last"))
    kind = dict(postings.dtypes)["word_id"]

    def run(key: tuple, rows: pa.Table, known: pa.Table) -> pa.Table:
        rows = rows.sort_by("seq")
        number: dict = {}
        give = lambda col: [number.setdefault(w, len(number)) for w in col.to_pylist()]
        before = give(known.sort_by("last").column("w"))
        rank = _scan(give(rows.column("word_id")), before)
        return rows.select(["block_id", "doc_id", "pos", "word_id"]).append_column("rank", pa.array(rank, pa.int64()))

    return p.groupBy("block_id", "stretch").cogroup(state.groupBy("b", "s")).applyInArrow(run, f"block_id int, doc_id bigint, pos int, word_id {kind}, rank bigint")


def codebook(ranks: DataFrame) -> DataFrame:
    """(block_id, words): word ids of each block in rank order."""
    return ranks.groupBy("block_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("rank", "word_id"))), lambda x: x["word_id"]).alias("words"))


def rank_bits(ranks: DataFrame) -> Column:
    return F.sum(F.col("n") * gamma_bits(F.col("rank")))


def with_gaps(postings: DataFrame) -> DataFrame:
    """Per (block, document): doc_gap from the block's previous document (first: doc_id + 1), and
    freq; and pos_gap of every occurrence from the document's previous one in the block."""
    in_doc = Window.partitionBy("block_id", "doc_id").orderBy("pos")
    return postings.withColumn("pos_gap", F.col("pos") - F.coalesce(F.lag("pos").over(in_doc), F.lit(0)))


def doc_runs(postings: DataFrame) -> DataFrame:
    """(block_id, doc_id, freq, doc_gap)."""
    per = postings.groupBy("block_id", "doc_id").agg(F.count(F.lit(1)).alias("freq"))
    w = Window.partitionBy("block_id").orderBy("doc_id")
    return per.withColumn("doc_gap", F.col("doc_id") - F.coalesce(F.lag("doc_id").over(w), F.lit(-1)))


def stream_bits(postings: DataFrame, ranks: DataFrame) -> DataFrame:
    """(block_id, n, doc_bits, freq_bits, pos_bits, rank_bits): gamma-coded size of each stream."""
    docs = doc_runs(postings).groupBy("block_id").agg(F.sum("freq").alias("n"), F.sum(gamma_bits(F.col("doc_gap"))).alias("doc_bits"), F.sum(gamma_bits(F.col("freq"))).alias("freq_bits"))
    pos = with_gaps(postings).groupBy("block_id").agg(F.sum(gamma_bits(F.col("pos_gap"))).alias("pos_bits"))
    rank = ranks.groupBy("block_id").agg(rank_bits(ranks).alias("rank_bits"))
    return docs.join(pos, "block_id").join(rank, "block_id")


def entropy(counts: DataFrame, group: str, n: str = "n") -> DataFrame:
    """(group, total, bits): empirical entropy of each group's symbols, times its size."""
    total = counts.groupBy(group).agg(F.sum(n).alias("total"), F.sum(F.col(n) * F.log2(n)).alias("nlogn"))
    return total.select(group, "total", (F.col("total") * F.log2("total") - F.col("nlogn")).alias("bits"))
