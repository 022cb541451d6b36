"""Mixing sources to target weights by Pareto order sampling.

A source's target is a share of all words by weight, at most ``max_repeats``
times its own.  Every document gets floor(target / size of source) whole copies;
the rest is a fixed-size sample: documents are ranked by random odds divided by
inclusion odds, and the ranking is cut where the words taken are nearest to
what is left.  The cut is found by counting words in ever finer rank bins, so no
source, however large, is sorted or gathered in one task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh, materialise, text_or_empty

#: Documents of one source are cut through 3 levels of 2^12 rank bins, then one by one.
LEVEL_BITS, LEVELS = 12, 3
TOP, SURE = 1 << 60, 1 << 40


def word_count(text: Column) -> Column:
    """Words of a text, null: none.  Starts are counted; the words are not built."""
    return F.regexp_count(text_or_empty(text), F.lit(r"[^\x20\x09-\x0D]++")).cast("bigint")


def sizes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """(doc_id, source, size): words of each document; null text has none."""
    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(source_col).cast("string").alias("source"), word_count(F.col(text_col)).alias("size"))


def source_targets(sized: DataFrame, weight_cycle: tuple[int, ...] = (1, 2, 3), weights: dict | None = None, total: float | None = None, max_repeats: float = 3.0) -> DataFrame:
    """(source, source_size, target), one row a source.

    Sources in code point order, null last, take the weights of the cycle in turn,
    or their own from ``weights``.  Targets are the fixed point of sharing by weight
    with caps: with sources sorted by cap per weight, the first k are capped and the
    others share the rest by weight, for the least k that leaves none above its cap.
    Works on one row a source."""
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    in_order = Window.orderBy(F.col("source").isNull(), F.col("source"))
    if weights is None:
        w = F.element_at(F.lit([float(x) for x in weight_cycle]), (F.pmod(F.row_number().over(in_order) - 1, F.lit(len(weight_cycle))) + 1).cast("int"))
    else:
        w = F.lit(0.0)
        for k, v in weights.items():
            w = F.when(F.col("source").eqNullSafe(F.lit(k)), F.lit(float(v))).otherwise(w)
    cap = F.when(F.col("w") > 0, F.col("source_size") * F.lit(float(max_repeats))).otherwise(F.lit(0.0))
    per = per.select("source", "source_size", w.alias("w")).select("*", cap.alias("cap"))
    by_cap = Window.orderBy(F.try_divide("cap", "w").asc_nulls_last(), F.col("source").isNull(), F.col("source"))
    before = by_cap.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    want = F.sum("source_size").over(everything).cast("double") if total is None else F.lit(float(total))
    rows = per.select("*", want.alias("want"), F.coalesce(F.sum("cap").over(before), F.lit(0.0)).alias("capped"), (F.sum("w").over(everything) - F.coalesce(F.sum("w").over(before), F.lit(0.0))).alias("open"))
    level = F.try_divide(F.col("want") - F.col("capped"), F.col("open"))
    rows = rows.select("*", F.when((F.col("w") > 0) & (level * F.col("w") <= F.col("cap")), level).alias("level"))
    first = F.first("level", ignorenulls=True).over(by_cap.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return rows.select("source", "source_size", F.least("cap", F.coalesce(first, F.lit(float("inf"))) * F.col("w")).alias("target")).withColumn("target", F.coalesce(F.nanvl("target", F.lit(0.0)), F.lit(0.0)))


def _uniform(seed: int, c: Column) -> Column:
    """Uniform in (0, 1) from a hash of the row's own value: reruns agree, whatever the partitions."""
    h = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(c.cast("string"), F.lit("~")))), 1, 13), 16, 10).cast("bigint")
    return (h.cast("double") + 0.5) / float(1 << 52)


def _sampled_part(sized: DataFrame, targets: DataFrame, size_power: float) -> DataFrame:
    """(source, source_size, target, whole, left, ratio, sure_size), one row a source.

    Documents of ``sure_size`` words or more are taken with certainty; the others' inclusion
    probability is ratio * size^size_power, so that the expected words are what the certain ones
    leave.  Sizes are gone through from the largest: each that would be included with
    probability 1 or more is certain, and what is left is rescaled for the smaller ones.  That
    window has a row for each distinct size of a source, whatever its number of documents."""
    t = targets.select("source", "source_size", "target", F.floor(F.col("target") / F.greatest("source_size", F.lit(1))).alias("whole"))
    t = materialise(t.select("*", (F.col("target") - F.col("whole") * F.col("source_size")).alias("left")), "targets")
    per = sized.filter("size > 0").groupBy("source", "size").agg(F.count(F.lit(1)).alias("n"))
    per = per.join(t.select(F.col("source").alias("s"), "left"), F.col("source").eqNullSafe(F.col("s"))).drop("s")
    power = F.pow(F.col("size").cast("double"), F.lit(size_power))
    larger = Window.partitionBy("source").orderBy(F.desc("size")).rowsBetween(Window.unboundedPreceding, -1)
    smaller = Window.partitionBy("source").orderBy(F.desc("size")).rowsBetween(Window.currentRow, Window.unboundedFollowing)
    words, mass = F.col("n") * F.col("size"), F.col("n") * F.col("size") * power
    per = per.select("source", "size", power.alias("power"), F.try_divide(F.col("left") - F.coalesce(F.sum(words).over(larger), F.lit(0)), F.sum(mass).over(smaller)).alias("ratio"))
    sure = F.col("ratio") * F.col("power") >= 1
    one = per.groupBy("source").agg(F.min(F.when(sure, F.col("size"))).alias("sure_size"), F.max(F.when(~sure, F.col("size"))).alias("next"))
    ratio = per.select(F.col("source").alias("s"), F.col("size").alias("at"), "ratio")
    one = one.join(ratio, F.col("source").eqNullSafe(F.col("s")) & (F.col("next") == F.col("at")), "left").select(F.col("source").alias("s"), "sure_size", "ratio")
    return materialise(t.join(one, F.col("source").eqNullSafe(F.col("s")), "left").drop("s"), "sampled")


def _rank(doc_id: Column, size: Column, ratio: Column, sure_size: Column, seed: int, size_power: float) -> Column:
    """Place of a document among its source's, in (0, TOP): certain ones below SURE, the others by random odds over inclusion odds."""
    u = _uniform(seed, doc_id)
    pi = F.greatest(F.lit(1e-12), F.least(F.lit(1 - 2.0**-20), F.coalesce(ratio, F.lit(0.0)) * F.pow(size.cast("double"), F.lit(size_power))))
    odds = (u / (1 - u)) / (pi / (1 - pi))
    # monotone map of (0, inf) to 60-bit integers: q / (1 + q)
    drawn = F.greatest(F.lit(SURE), F.least(F.floor(odds / (1 + odds) * float(TOP)), F.lit(TOP - 1)))
    return F.when(size >= sure_size, F.floor(u * float(SURE))).otherwise(drawn).cast("bigint")


def _copies(rank: Column, doc_id: Column, whole: Column, left: Column, cut_rank: Column, cut_id: Column) -> Column:
    chosen = (rank < cut_rank) | ((rank == cut_rank) & (doc_id <= cut_id))
    return (whole + F.when((left > 0) & F.coalesce(chosen, F.lit(False)), 1).otherwise(0)).cast("bigint")


def _ranked(sized: DataFrame, t: DataFrame, seed: int, size_power: float) -> DataFrame:
    rows = sized.join(t, sized.source.eqNullSafe(t.source)).drop(t.source)
    rank = _rank(F.col("doc_id"), F.col("size"), F.col("ratio"), F.col("sure_size"), seed, size_power)
    return materialise(rows.select("doc_id", "source", "size", "source_size", "target", "whole", "left", rank.alias("rank")), "ranked")


def pareto_mix(sized: DataFrame, targets: DataFrame, seed: int = 42, size_power: float = 0.5) -> DataFrame:
    """(doc_id, source, size, source_size, target, copies, taken) of every row of ``sized``.

    Inclusion probabilities of the sampled part are proportional to size to the power
    ``size_power`` and scaled, per source, so that the expected words are what is left
    of the target after whole copies; documents that would reach 1 are certain, and the others
    are scaled to the rest.  Words taken from a source differ from its target by at most half the size of
    the document at the cut.  Repeated ids are told apart by nothing but their rank, so they share fate up to
    the cut.  Empty documents take no words; empty tables give an empty result."""
    ranked = _ranked(sized, _sampled_part(sized, targets, size_power), seed, size_power)
    cut = _cuts(ranked)
    out = ranked.join(cut, ranked.source.eqNullSafe(cut.source), "left").drop(cut.source)
    copies = _copies(F.col("rank"), F.col("doc_id"), F.col("whole"), F.col("left"), F.col("cut_rank"), F.col("cut_id"))
    return out.select("doc_id", "source", "size", F.col("source_size").cast("bigint"), "target", copies.alias("copies"), (copies * F.col("size")).cast("bigint").alias("taken"))


def with_copies(docs: DataFrame, copies_col: str, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = 42, size_power: float = 0.5) -> DataFrame:
    """``docs`` with all its columns and, last, how often the mix takes each row.

    A row's copies follow from its own id, size and source and from one row a source, which is all
    that is joined: texts do not move unless sources are too many to broadcast.  Rows that repeat an id are each
    counted; the same cases as in ``pareto_mix`` hold."""
    sized = materialise(sizes(docs, id_col, text_col, source_col), "sizes")
    t = _sampled_part(sized, source_targets(sized), size_power)
    cut = _cuts(_ranked(sized, t, seed, size_power))
    plan = t.join(cut.withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s")), "left").drop("s")
    plan = materialise(plan.select(F.struct(*[c for c in plan.columns if c != "source"]).alias(copies_col), F.col("source").alias(f"{copies_col}_of")), "plan")
    p = lambda c: F.col(copies_col)[c]
    # counted once, in a column of its own, below the join: the expressions above use it many times
    size_col = fresh(docs, f"{copies_col}_size")
    doc_id, size = F.col(id_col).cast("bigint"), F.col(size_col)
    rank = _rank(doc_id, size, p("ratio"), p("sure_size"), seed, size_power)
    copies = _copies(rank, doc_id, p("whole"), p("left"), p("cut_rank"), p("cut_id"))
    rows = docs.withColumn(size_col, word_count(F.col(text_col))).join(plan, F.col(source_col).cast("string").eqNullSafe(F.col(f"{copies_col}_of")))
    return rows.select(*[F.col(c) for c in docs.columns], copies.alias(copies_col))


def _cuts(ranked: DataFrame) -> DataFrame:
    """(source, cut_rank, cut_id): the last document taken of each source."""
    inside = ranked.filter("left > 0 and size > 0").select("source", "doc_id", "size", "rank", F.col("left").alias("need"))
    taken = F.col("sum") - F.col("words")
    for level in range(LEVELS):
        bin_ = F.shiftright("rank", 60 - LEVEL_BITS * (level + 1))
        hist = inside.groupBy("source", bin_.alias("bin")).agg(F.sum("size").alias("words"), F.first("need").alias("need"))
        order = Window.partitionBy("source").orderBy("bin")
        marks = hist.select("source", "bin", "words", "need", F.sum("words").over(order).alias("sum"))
        # the bin where the running sum passes what is needed; the last one if none does
        last = F.lead("bin").over(order).isNull()
        cross = marks.select("*", last.alias("last")).filter((taken < F.col("need")) & ((F.col("sum") >= F.col("need")) | F.col("last")))
        cross = materialise(cross.select(F.col("source").alias("s"), F.col("bin").alias("at"), (F.col("need") - taken).alias("rest")), "cross")
        inside = inside.join(cross, inside.source.eqNullSafe(cross.s) & (bin_ == F.col("at"))).select("source", "doc_id", "size", "rank", F.col("rest").alias("need"))
    order = Window.partitionBy("source").orderBy("rank", "doc_id")
    run = inside.select("*", F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)).alias("sum"))
    gap = F.abs(F.col("sum") - F.col("need"))
    # leave even the first one if taking it would miss by more; every later one then misses by more still
    run = run.select("source", "rank", "doc_id", gap.alias("gap"), (F.col("need") <= gap).alias("none"))
    best = run.groupBy("source").agg(F.min_by(F.struct("rank", "doc_id", "none"), F.struct("gap", "rank", "doc_id")).alias("b"))
    return materialise(best.select("source", F.col("b.rank").alias("cut_rank"), F.when(F.col("b.none"), F.lit(-(1 << 62))).otherwise(F.col("b.doc_id")).cast("bigint").alias("cut_id")), "cuts")
