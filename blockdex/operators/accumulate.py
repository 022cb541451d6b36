"""Posting accumulation in one or more levels, inverted lists, array growth, and caches."""

from __future__ import annotations

from math import ceil

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.formulas import harmonic
from ..functions.text import packed


def width(k: int, levels: int) -> int:
    """Children of a node so that ``levels`` levels reach k leaves."""
    w = max(1, round(k ** (1 / levels)))
    while w**levels < k:
        w += 1
    return w


def accumulate(postings: DataFrame, k: int, levels: int = 2, partitions: int | None = None, docs_per_shard: int = 1_000_000) -> DataFrame:
    """Postings gathered by block and in document order within each block.

    levels = 1 shuffles by block; more levels shuffle by the group of a block's leading
    digits and leave the rest to the sort within the task, so a mapper fills about
    k^(1/levels) buffers, not k.  The sort key holds no word: blocks are never in word order.
    Each group is dealt by ranges of ``docs_per_shard`` documents too, so a block with a very frequent
    word is several tasks, each with its own stretch of documents."""
    key = F.col("block_id") if levels == 1 else F.floor(F.col("block_id") / width(k, levels) ** (levels - 1)).cast("int")
    shuffled = postings.withColumn("group_id", key).withColumn("shard", F.floor(F.col("doc_id") / docs_per_shard).cast("int"))
    shuffled = shuffled.repartition(partitions, "group_id", "shard") if partitions else shuffled.repartition("group_id", "shard")
    return shuffled.sortWithinPartitions("block_id", "shard", "doc_id", "pos").drop("shard")


def accumulate_inverted(occ: DataFrame, buckets: int = 1024, levels: int = 2, docs_per_shard: int = 1_000_000) -> DataFrame:
    """(word, doc_id, pos) gathered by word.  Words are not known beforehand, so with two
    levels the first key is a hash bucket.  A list is dealt by ranges of documents too: a very frequent word is several tasks."""
    key = F.pmod(F.xxhash64("word"), F.lit(buckets)) if levels > 1 else F.col("word")
    shard = F.floor(F.col("doc_id") / docs_per_shard)
    return occ.withColumn("bucket", key.cast("string")).withColumn("shard", shard).repartition("bucket", "shard").sortWithinPartitions("word", "shard", "doc_id", "pos").drop("bucket", "shard")


def invert_by_sort(occ: DataFrame) -> DataFrame:
    """The sorting baseline: one total order by word, document, position."""
    return occ.orderBy("word", "doc_id", "pos")


def inverted_lists(occ: DataFrame, level: str = "word") -> DataFrame:
    """(word, doc_id, tf[, positions]): one row a word and document, so a list of any length
    is many rows and never one."""
    g = occ.groupBy("word", "doc_id")
    tf = F.count(F.lit(1)).alias("tf")
    return g.agg(tf) if level == "doc" else g.agg(tf, F.array_sort(F.collect_list("pos")).alias("positions"))


def growth_waste(sizes: DataFrame, policy: str = "double", factor: float = 1.5, size: str = "cf") -> DataFrame:
    """(size, capacity, copied) of lists grown to ``size`` elements one by one from capacity 1.

    double: capacity is the next power of two; factor: capacities are ceil(c * factor); exact: no waste."""
    n = F.col(size)
    if policy == "exact":
        return sizes.select(n.alias("size"), n.alias("capacity"), F.lit(0).cast("bigint").alias("copied"))
    if policy == "double":
        bits = F.length(F.bin(n - 1)).cast("int")
        cap = F.when(n <= 1, F.lit(1).cast("bigint")).otherwise(F.call_function("shiftleft", F.lit(1).cast("bigint"), bits))
        return sizes.select(n.alias("size"), cap.alias("capacity"), (cap - 1).alias("copied"))
    steps, c = [1], 1
    while c < 1 << 50:
        c = max(c + 1, ceil(c * factor))
        steps.append(c)
    ladder = F.lit(steps)
    cap = F.element_at(F.filter(ladder, lambda x: x >= n), 1)
    copied = F.aggregate(F.filter(ladder, lambda x: x < n), F.lit(0).cast("bigint"), lambda a, x: a + x)
    return sizes.select(n.alias("size"), cap.alias("capacity"), copied.alias("copied"))


# ---- caches ------------------------------------------------------------------


def trace(postings: DataFrame, list_id: Column | str = "block_id") -> DataFrame:
    """(seq, list_id): lists touched, in occurrence order."""
    return postings.select(packed().alias("seq"), (F.col(list_id) if isinstance(list_id, str) else list_id).alias("list_id"))


def cache_two_way(accesses: DataFrame, sets: int, ways: int = 2) -> DataFrame:
    """(accesses, hits, misses) of an LRU cache of ``sets`` sets with 1 or 2 ways, in SQL windows.

    Within a set an access that repeats the last list is a hit; after such repeats are
    collapsed, a two-way set hits exactly if the list is the one two back.  Every set is a
    partition of its own."""
    w = Window.partitionBy("s").orderBy("seq")
    a = accesses.select(F.pmod("list_id", F.lit(sets)).alias("s"), "seq", "list_id").withColumn("prev", F.lag("list_id").over(w))
    fresh = a.filter(F.col("prev").isNull() | (F.col("prev") != F.col("list_id")))
    if ways == 1:
        missed = fresh.agg(F.count(F.lit(1)).alias("m"))
    else:
        two = fresh.withColumn("two", F.lag("list_id", 2).over(w))
        missed = two.agg(F.count_if(F.col("two").isNull() | (F.col("two") != F.col("list_id"))).alias("m"))
    total = accesses.agg(F.count(F.lit(1)).alias("accesses"))
    return total.crossJoin(F.broadcast(missed)).select("accesses", (F.col("accesses") - F.col("m")).alias("hits"), F.col("m").alias("misses"))


def cache_lru(accesses: DataFrame, sets: int, ways: int) -> DataFrame:
    """(s, accesses, misses) of a ``ways``-way LRU cache, any number of ways; one set a group, read in order."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        lines: list[int] = []
        misses = 0
        for x in rows.sort_values("seq")["list_id"].tolist():
            if x in lines:
                lines.remove(x)
            else:
                misses += 1
                if len(lines) == ways:
                    lines.pop()
            lines.insert(0, x)
        return pd.DataFrame({"s": [rows["s"].iloc[0]], "accesses": [len(rows)], "misses": [misses]})

    return accesses.select(F.pmod("list_id", F.lit(sets)).cast("bigint").alias("s"), "seq", "list_id").groupBy("s").applyInPandas(run, "s bigint, accesses bigint, misses bigint")


def zipf_trace(spark, n: int, lists: int, alpha: float, seed: int = 42) -> DataFrame:
    """(seq, list_id): n accesses with Zipf(alpha) frequencies over ``lists`` lists, by inverse lookup of a hash."""
    h = harmonic(lists, alpha)
    edges = np.cumsum(np.arange(1, lists + 1) ** -alpha / h)

    @F.arrow_udf("int")
    def rank_of(u):
        import pyarrow as pa

        return pa.array(np.minimum(np.searchsorted(edges, u.to_numpy(zero_copy_only=False)), lists - 1).astype(np.int32))

    u = (F.pmod(F.xxhash64(F.col("id"), F.lit(seed)), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    # neighbours in rank are spread over lists, as words of like frequency are in an alphabet
    spread = F.pmod(rank_of(u) * F.lit(7919), F.lit(lists)).cast("int")
    return spark.range(n).select(F.col("id").alias("seq"), (spread if np.gcd(7919, lists) == 1 else rank_of(u)).alias("list_id"))
