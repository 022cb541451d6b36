"""Block boundaries: from a full pass, from random, area and document samples.

A boundary table is (block_id, lo, hi): block i holds the words with lo <= word < hi;
the first lo is the empty string and the last hi is null.  It has k rows at most, so it
may go to the driver and be broadcast.
"""

from __future__ import annotations

from bisect import bisect_right

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import hash60, keep_share, words
from ..scratch import materialise, running_total


def cumulative(counts: DataFrame) -> DataFrame:
    """(word, cf, cum): running occurrences in word order, by range partitions."""
    return running_total(counts.select("word", "cf"), ["word"], "cf")


def _table(cuts: DataFrame) -> DataFrame:
    """Boundaries of the words in column lo; duplicates collapse.  k rows, so one window is one small task."""
    order = Window.orderBy("lo")
    los = cuts.select("lo").distinct()
    return los.select((F.row_number().over(order) - 1).alias("block_id"), "lo", F.lead("lo").over(order).alias("hi"))


def from_counts(counts: DataFrame, k: int, isolate: bool = False) -> DataFrame:
    """Cut all occurrences into k ranges: a word goes to block floor(occurrences before it * k / n).

    Blocks that get no word collapse.  With ``isolate`` a word of at least one ideal block has a
    block of its own."""
    cum = materialise(cumulative(counts), "cum")
    n = cum.agg(F.coalesce(F.max("cum"), F.lit(0))).first()[0]
    if not n:
        return counts.sparkSession.createDataFrame([(0, "", None)], "block_id int, lo string, hi string")
    before = F.col("cum") - F.col("cf")
    firsts = cum.groupBy(F.floor(before * k / n).alias("b")).agg(F.min("word").alias("lo"))
    cuts = firsts.select("lo")
    if isolate:
        heavy = cum.filter(F.col("cf") * k >= n)
        cuts = cuts.unionByName(heavy.select(F.col("word").alias("lo"))).unionByName(heavy.select(F.concat("word", F.lit("\u0001")).alias("lo")))
    return _table(_open_first(cuts))


def _open_first(cuts: DataFrame) -> DataFrame:
    """The least cut becomes the empty string, so words before it have a block."""
    low = cuts.agg(F.min("lo").alias("_low"))
    return cuts.crossJoin(F.broadcast(low)).select(F.when(F.col("lo") == F.col("_low"), "").otherwise(F.col("lo")).alias("lo"))


#: Distinct sampled words that the driver cuts by itself; a larger sample is cut in a distributed way, with the same result.
DRIVER_WORDS = 1_000_000


def from_sample(sample: DataFrame, k: int, driver_words: int = DRIVER_WORDS) -> DataFrame:
    """Boundaries from sampled occurrences (column word): every s-th word of the sorted sample
    opens a block, s = sampled / k.  Works on the sample's word counts, not on its rows."""
    spark = sample.sparkSession
    counts = sample.groupBy("word").agg(F.count(F.lit(1)).alias("cf"))
    few = counts.limit(driver_words + 1).collect()
    if len(few) <= driver_words:
        s, cum, lows = sum(r["cf"] for r in few) // k, 0, {""}
        for r in sorted(few, key=lambda r: r["word"]):
            before, cum = cum, cum + r["cf"]
            if not s or min(cum // s, k - 1) > min(before // s, k - 1):
                lows.add(r["word"])
        lows = sorted(lows)
        return spark.createDataFrame([(i, lo, hi) for i, (lo, hi) in enumerate(zip(lows, [*lows[1:], None]))], "block_id int, lo string, hi string")
    cum = materialise(cumulative(counts), "sample")
    m = cum.agg(F.coalesce(F.max("cum"), F.lit(0))).first()[0]
    s = m // k
    if not s:
        cuts = cum.select(F.col("word").alias("lo"))
    else:
        # the word at sorted place j (from 1) is a cut if j is a multiple of s, but not the k-th
        reached = lambda c: F.least(F.floor(c / s), F.lit(k - 1))
        cuts = cum.filter(reached(F.col("cum")) > reached(F.col("cum") - F.col("cf"))).select(F.col("word").alias("lo"))
    return _table(cuts.unionByName(spark.createDataFrame([("",)], "lo string")))


def random_sample(occ: DataFrame, share: float, seed: int = 42) -> DataFrame:
    """Each occurrence with probability ``share``, by a hash of its place: reruns agree."""
    return occ.filter(keep_share(share, seed, F.col("doc_id"), F.col("pos")))


def fixed_sample(occ: DataFrame, size: int, seed: int = 42) -> DataFrame:
    """Exactly ``size`` occurrences (all, if fewer): those of least hash."""
    return occ.withColumn("_h", hash60(str(seed), F.col("doc_id"), F.col("pos"))).orderBy("_h", "doc_id", "pos").limit(size).drop("_h")


def area_sample(docs: DataFrame, k: int, s: int, passages: int = 5000, keep: float = 0.1, seed: int = 42, weight: str = "n_chars") -> DataFrame:
    """(doc_id, pos, word) from ``passages`` passages, each occurrence in them kept with probability ``keep``.

    A passage falls on a document with probability in proportion to ``weight`` (a stored
    column, so choosing reads no text) and starts at a random token; it is cut at the
    document's end.  Only chosen documents are tokenised."""
    length = max(1, round(s * k / (passages * keep)))
    cum = materialise(running_total(docs.select("doc_id", F.greatest(F.col(weight).cast("bigint"), F.lit(0)).alias("w")), ["doc_id"], "w"), "weights")
    total = cum.agg(F.coalesce(F.max("cum"), F.lit(0))).first()[0]
    if not total:
        return docs.select(F.col("doc_id"), F.lit(0).alias("pos"), F.lit("").alias("word")).limit(0)
    width = max(1, total // passages)
    darts = docs.sparkSession.range(passages).select(F.col("id").alias("passage"), F.pmod(hash60(str(seed), F.lit("dart"), F.col("id")), F.lit(total)).alias("at"))
    darts = darts.withColumn("bin", F.floor(F.col("at") / width))
    spans = cum.filter("w > 0").select("doc_id", (F.col("cum") - F.col("w")).alias("lo"), F.col("cum").alias("hi"))
    spans = spans.withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))))
    chosen = darts.join(spans, "bin").filter((F.col("at") >= F.col("lo")) & (F.col("at") < F.col("hi"))).select("doc_id", "passage")
    texts = chosen.join(docs.select("doc_id", "text"), "doc_id").select("doc_id", "passage", words(F.col("text")).alias("w")).filter(F.size("w") > 0)
    first = F.pmod(hash60(str(seed), F.lit("start"), F.col("passage")), F.size("w")).cast("int")
    cut = texts.select("doc_id", "passage", first.alias("first"), F.slice("w", first + 1, F.lit(length)).alias("w"))
    occ = cut.select("doc_id", "passage", "first", F.posexplode("w").alias("p", "word")).select("doc_id", "passage", (F.col("first") + F.col("p") + 1).alias("pos"), "word")
    return occ.filter(keep_share(keep, seed, F.col("passage"), F.col("pos")))


def passage_sample(docs: DataFrame, k: int, s: int, passages: int = 5000, keep: float = 0.1, seed: int = 42, weight: str = "n_chars") -> DataFrame:
    """(doc_id, pos, word) like ``area_sample``, with about ``passages`` passages, in one scan without a join.

    A document draws its own number of passages, on average in proportion to ``weight``;
    those that draw none are dropped before they are tokenised."""
    length = max(1, round(s * k / (passages * keep)))
    w = F.greatest(F.col(weight).cast("bigint"), F.lit(0))
    total = docs.agg(F.coalesce(F.sum(w), F.lit(0))).first()[0]
    u = F.pmod(hash60(str(seed), F.lit("area"), F.col("doc_id")), F.lit(1 << 40)) / float(1 << 40)
    drawn = docs.select("doc_id", "text", F.floor(w * (passages / max(1, total)) + u).cast("int").alias("n")).filter("n > 0")
    # the documents drawn are few and long, and often lie in few splits: they are tokenised by all cores
    drawn = drawn.repartition(docs.sparkSession.sparkContext.defaultParallelism, "doc_id")
    texts = drawn.select("doc_id", words(F.col("text")).alias("w"), F.explode(F.sequence(F.lit(1), F.col("n"))).alias("passage")).filter(F.size("w") > 0)
    # a passage lies inside its document; one cut short by a short document keeps more of its occurrences instead
    first = F.pmod(hash60(str(seed), F.lit("start"), F.col("doc_id"), F.col("passage")), F.greatest(F.lit(1), F.size("w") - length + 1)).cast("int")
    cut = texts.select("doc_id", "passage", first.alias("first"), F.slice("w", first + 1, F.lit(length)).alias("w"))
    share = F.least(F.lit(1.0), F.lit(keep * length) / F.size("w"))
    occ = cut.select("doc_id", "passage", "first", share.alias("share"), F.posexplode("w").alias("p", "word"))
    u = F.pmod(hash60(str(seed), F.col("doc_id"), F.col("passage"), F.col("first") + F.col("p")), F.lit(1_000_000))
    return occ.filter(u < F.col("share") * 1_000_000).select("doc_id", (F.col("first") + F.col("p") + 1).alias("pos"), "word")


def sample_documents(docs: DataFrame, share: float, seed: int = 42) -> DataFrame:
    return docs.filter(keep_share(share, seed, F.col("doc_id")))


def by_spark_ranges(occ: DataFrame, k: int) -> DataFrame:
    """Boundaries as Spark's own range exchange samples them."""
    ranged = occ.select("word").repartitionByRange(k, "word").groupBy(F.spark_partition_id().alias("p")).agg(F.min("word").alias("lo"))
    return _table(_open_first(ranged.select("lo")))


def by_quantile_sketch(occ: DataFrame, k: int) -> DataFrame:
    """Boundaries from a mergeable quantile sketch over the first 7 bytes of each word."""
    code = F.conv(F.rpad(F.substring(F.hex(F.encode("word", "utf-8")), 1, 14), 14, "0"), 16, 10).cast("bigint")
    sketch = occ.agg(F.kll_sketch_agg_bigint(code).alias("s"))
    asked = F.array(*[F.kll_sketch_get_quantile_bigint("s", F.lit(i / k)) for i in range(1, k)]) if k > 1 else F.lit([]).cast("array<bigint>")
    marks = sketch.select(F.explode(asked).alias("q"))
    cuts = marks.select(F.to_binary(F.lpad(F.hex("q"), 14, "0"), F.lit("hex")).alias("b")).select(F.try_validate_utf8(F.rtrim(F.col("b").cast("string"), F.lit("\u0000"))).alias("lo")).filter("lo is not null")
    return _table(cuts.unionByName(occ.sparkSession.createDataFrame([("",)], "lo string")))


# ---- word to block -----------------------------------------------------------


def starts(boundaries: DataFrame) -> list[str]:
    """The k lower ends, for searching on the driver or in tasks."""
    return [r[0] for r in boundaries.orderBy("block_id").select("lo").collect()]


def assign_by_search(df: DataFrame, boundaries: DataFrame, word: str = "word") -> DataFrame:
    """``df`` with block_id, by binary search in the broadcast boundaries, a batch at a time."""
    lows = starts(boundaries)

    @F.arrow_udf("int")
    def block_of(w: pa.Array) -> pa.Array:
        # a batch repeats words: search once for each distinct one
        d = w.dictionary_encode()
        at = pa.array([None if x is None else bisect_right(lows, x) - 1 for x in d.dictionary.to_pylist()], pa.int32())
        return at.take(d.indices)

    return df.withColumn("block_id", block_of(F.col(word)))


def assign_by_gram(df: DataFrame, boundaries: DataFrame, word: str = "word", gram: int = 3) -> DataFrame:
    """``df`` with block_id, all in Catalyst: an equi-join on the first letters, then the range test.

    Each first-letters group has a list of the few blocks that its words can fall in."""
    grams = df.select(F.substring(word, 1, gram).alias("_gram"), F.concat(F.substring(word, 1, gram), F.lit("\U0010ffff")).alias("_top")).distinct()
    ends = assign_by_search(assign_by_search(grams, boundaries, "_gram").withColumnRenamed("block_id", "_a"), boundaries, "_top").withColumnRenamed("block_id", "_b")
    meets = ends.select("_gram", F.explode(F.sequence("_a", "_b")).alias("block_id")).join(F.broadcast(boundaries), "block_id")
    out = df.withColumn("_gram", F.substring(word, 1, gram)).join(meets, "_gram").filter((F.col(word) >= F.col("lo")) & (F.col("hi").isNull() | (F.col(word) < F.col("hi"))))
    return out.drop("_gram", "lo", "hi")


def assign_as_of(df: DataFrame, boundaries: DataFrame, word: str = "word") -> DataFrame:
    """``df`` with block_id, for boundary tables too large to broadcast: boundaries and words are
    sorted together by range, and the last boundary is carried forward over partition ends."""
    cols = df.columns
    marks = boundaries.select(F.col("lo").alias(word), "block_id", *[F.lit(None).cast(t).alias(c) for c, t in df.dtypes if c != word], F.lit(0).alias("_kind"))
    rows = df.select(*cols, F.lit(None).cast("int").alias("block_id"), F.lit(1).alias("_kind"))
    both = materialise(rows.unionByName(marks.select(*rows.columns)).repartitionByRange(word, "_kind").withColumn("_p", F.spark_partition_id()), "asof")
    last = both.groupBy("_p").agg(F.max("block_id").alias("_m"))
    carried = last.select("_p", F.max("_m").over(Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)).alias("_carry"))
    w = Window.partitionBy("_p").orderBy(word, "_kind").rowsBetween(Window.unboundedPreceding, 0)
    out = both.join(F.broadcast(carried), "_p").withColumn("block_id", F.coalesce(F.max("block_id").over(w), F.col("_carry")))
    return out.filter("_kind = 1").select(*cols, "block_id")


def postings(occ: DataFrame, boundaries: DataFrame, word_id: Column) -> DataFrame:
    """(block_id, doc_id, pos, word_id) of every occurrence."""
    return assign_by_search(occ, boundaries).select("block_id", "doc_id", "pos", word_id.alias("word_id"))
