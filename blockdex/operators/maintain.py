"""Index maintenance: the strategies as counted work, and updates of a stored block index.

Ledgers have one row a step: postings read and written, and seeks.  They come from one
aggregate (key, step, n) - key is a word or a block, step 0 what is indexed at first -
and windows over the steps of each key.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..scratch import materialise
from . import splitters
from .build import FULL, BlockIndex, BuildSpec, commit, counted, decode_run, group_span, portable_id, segment_rows, write_batch, write_segments, write_vocabulary_of


def _running(per: DataFrame) -> DataFrame:
    w = Window.partitionBy("key").orderBy("step").rowsBetween(Window.unboundedPreceding, -1)
    return per.withColumn("before", F.coalesce(F.sum("n").over(w), F.lit(0)))


def remerge(per: DataFrame) -> DataFrame:
    """The whole index is read and written again at every step."""
    steps = per.groupBy("step").agg(F.sum("n").alias("added"))
    w = Window.orderBy("step").rowsBetween(Window.unboundedPreceding, -1)
    s = steps.withColumn("before", F.coalesce(F.sum("added").over(w), F.lit(0))).filter("step > 0")
    return s.select("step", (F.col("before") + F.col("added")).alias("read"), (F.col("before") + F.col("added")).alias("written"), F.lit(2).cast("bigint").alias("seeks"))


def in_place_lists(per: DataFrame) -> DataFrame:
    """Lists in slots of the next power of two: appended where they fit, else copied to a new slot."""
    p = _running(per).filter("step > 0")
    slot = F.when(F.col("before") == 0, 0).otherwise(F.pow(F.lit(2), F.when(F.col("before") <= 1, 0).otherwise(F.length(F.bin(F.col("before") - 1))))).cast("bigint")
    move = (F.col("before") > 0) & (F.col("before") + F.col("n") > slot)
    return p.groupBy("step").agg(F.sum(F.when(move, F.col("before")).otherwise(0)).cast("bigint").alias("read"), F.sum(F.col("n") + F.when(move, F.col("before")).otherwise(0)).cast("bigint").alias("written"), F.sum(F.when(move, 2).otherwise(1)).cast("bigint").alias("seeks"))


def hybrid(per: DataFrame, threshold: int) -> DataFrame:
    """Lists that have reached the threshold are updated in place, the others are merged."""
    p = _running(per)
    long = F.col("before") >= threshold
    slot = F.when(F.col("before") == 0, 0).otherwise(F.pow(F.lit(2), F.when(F.col("before") <= 1, 0).otherwise(F.length(F.bin(F.col("before") - 1))))).cast("bigint")
    move = long & (F.col("before") + F.col("n") > slot)
    rows = p.filter("step > 0").groupBy("step").agg(
        F.sum(F.when(move, F.col("before")).otherwise(0)).cast("bigint").alias("long_read"),
        F.sum(F.when(long, F.col("n") + F.when(move, F.col("before")).otherwise(0)).otherwise(0)).cast("bigint").alias("long_written"),
        F.sum(F.when(long, F.when(move, 2).otherwise(1)).otherwise(0)).cast("bigint").alias("seeks"))
    short = _short_totals(per, threshold)
    return rows.join(short, "step").select("step", (F.col("long_read") + F.col("short")).alias("read"), (F.col("long_written") + F.col("short")).alias("written"), (F.col("seeks") + 2).alias("seeks"))


def _short_totals(per: DataFrame, threshold: int) -> DataFrame:
    """(step, short): postings in all short lists after each step, those not touched in it included."""
    w = Window.partitionBy("key").orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    t = per.withColumn("total", F.sum("n").over(w)).withColumn("before", F.col("total") - F.col("n"))
    # a list adds n while its size before the step is short, and takes all of it away at the step after it turns long
    turned = t.filter((F.col("total") >= threshold) & (F.col("before") < threshold)).select((F.col("step") + 1).alias("step"), (-F.col("total")).alias("d"))
    change = t.filter(F.col("before") < threshold).select("step", F.col("n").alias("d")).unionByName(turned)
    steps = per.select("step").distinct()
    per_step = steps.join(change.groupBy("step").agg(F.sum("d").alias("d")), "step", "left")
    out = per_step.withColumn("short", F.sum(F.coalesce("d", F.lit(0))).over(Window.orderBy("step").rowsBetween(Window.unboundedPreceding, 0)))
    return out.select("step", F.col("short").cast("bigint").alias("short"))


def best_threshold(per: DataFrame, candidates: list[int], seek_cost: float) -> int:
    """The candidate whose ledger has the least postings moved plus seek_cost a seek."""
    def cost(t: int) -> float:
        r = hybrid(per, t).agg(F.sum(F.col("read") + F.col("written")), F.sum("seeks")).first()
        return (r[0] or 0) + seek_cost * (r[1] or 0)

    return min(candidates, key=cost)


def geometric(added: list[int], r: int = 3) -> list[dict]:
    """Ledger rows of a hierarchy of indexes with capacities M * r^i, M the size of the first update."""
    levels: list[float] = []
    out = []
    base = max(1, added[0] if added else 1)
    for step, m in enumerate(added):
        read = written = merges = 0
        levels = levels or [0]
        read += levels[0] + m
        levels[0] += m
        written += levels[0]
        i = 0
        while levels[i] > base * r ** (i + 1):
            if i + 1 == len(levels):
                levels.append(0)
            read += levels[i] + levels[i + 1]
            levels[i + 1] += levels[i]
            levels[i] = 0
            written += levels[i + 1]
            merges += 1
            i += 1
        out.append({"step": step, "read": int(read), "written": int(written), "merges": merges, "levels": sum(x > 0 for x in levels)})
    return out


def block_in_place(per: DataFrame, slack: float = 2.0, max_full: int = 10) -> DataFrame:
    """Blocks with slack: what is new is appended, one seek a touched block.  ``full`` counts blocks beyond
    their slot; from ``max_full`` on the index is rebuilt (copied) at that step."""
    p = _running(per)
    base = F.first("n").over(Window.partitionBy("key").orderBy("step"))
    p = p.withColumn("slot", F.ceil(base * slack))
    full = (F.col("before") + F.col("n")) > F.col("slot")
    rows = p.filter("step > 0").groupBy("step").agg(F.sum("n").cast("bigint").alias("added"), F.count(F.lit(1)).alias("seeks"), F.count_if(full & (F.col("before") <= F.col("slot"))).alias("newly_full"))
    return rows.select("step", F.lit(0).cast("bigint").alias("read"), F.col("added").alias("written"), "seeks", "newly_full", (F.col("newly_full") >= max_full).alias("rebuild"))


def append_batch(spark: SparkSession, path: str, docs: DataFrame, batch: int, spec: BuildSpec) -> int:
    """Append documents to a stored index as batch ``batch`` (1 or more), with its present boundaries.

    Documents that the index knows are left out (inserts only): their ids are read, no posting
    is.  A batch that is committed is not written again, and one without a commit is
    overwritten, so repeats and crashes change nothing.  Returns segments written."""
    if batch < 1:
        raise ValueError("batch 0 is the build")
    ix = BlockIndex(spark, path)
    if batch in ix.batches:
        return 0
    new = materialise(docs.join(ix.docs.select("doc_id"), "doc_id", "left_anti").select("doc_id", "text"), "batch")
    return write_batch(new, path, spec, ix.boundaries, batch)


def recoded(segments: DataFrame, lows: list[str], span: int) -> DataFrame:
    """Segments with fragments, cut at other boundaries.  A run is one task call, as large as the memory limit let it grow;
    its words come with it, so nothing is joined."""

    def run(key: tuple, t: pa.Table) -> pa.Table:
        rows = t.to_pylist()
        df: dict[str, int] = {}
        for r in rows:
            for w, n in zip(r["words"], r["dfs"], strict=True):
                df[w] = df.get(w, 0) + n
        names = list(df)
        ids = np.fromiter(map(portable_id, names), np.int64, len(names))
        order = np.argsort(ids)
        doc, pos, word = (np.concatenate(x) for x in zip(*(decode_run(r) for r in rows), strict=True))
        num = order[np.searchsorted(ids[order], word)]
        return pa.Table.from_batches([segment_rows(doc, pos, num, names, np.array(list(df.values())), lows, span, key[0].as_py())])

    return segments.select(*[c for c in segments.columns if c != "batch"]).groupBy("run_id").applyInArrow(run, FULL)


def rebuild(spark: SparkSession, path: str, to: str, spec: BuildSpec) -> BlockIndex:
    """A new generation in the folder ``to``, all batches in one, with boundaries recomputed from
    merged word counts; texts are not read."""
    ix = BlockIndex(spark, path)
    bounds = splitters.from_counts(ix.vocabulary, spec.k)
    bounds.coalesce(1).write.parquet(f"{to}/boundaries")
    lows = splitters.starts(spark.read.schema("block_id int, lo string, hi string").parquet(f"{to}/boundaries"))
    write_segments(recoded(ix.segments, lows, group_span(spec.k, spec.levels)), to, 0)
    write_vocabulary_of(spark, to, 0, spec)
    ix.docs.select("doc_id").write.mode("overwrite").parquet(f"{to}/docs/batch=0")
    commit(spark, to, 0, *counted(spark, to, 0))
    return BlockIndex(spark, to)


def append_or_rebuild(spark: SparkSession, path: str, to: str, docs: DataFrame, batch: int, spec: BuildSpec, slack: float = 2.0, max_full: int = 10, growth: float = 1.5) -> str:
    """Append a batch; then, if ``rebuild_due`` says so, rebuild into ``to``.  Returns the folder in use."""
    append_batch(spark, path, docs, batch, spec)
    ix = BlockIndex(spark, path)
    base = next(r["postings"] for r in ix.commits if r["batch"] == 0)
    now = sum(r["postings"] for r in ix.commits)
    sizes = ix.segments.groupBy("block_id").agg(F.sum(F.when(F.col("batch") == 0, F.col("n_postings")).otherwise(0)).alias("base"), F.sum("n_postings").alias("size"))
    full = sizes.filter(F.col("size") > slack * F.col("base")).count()
    if not rebuild_due(base, now, full, growth, max_full):
        return path
    rebuild(spark, path, to, spec)
    return to


def rebuild_due(indexed_at_last: int, now: int, full_blocks: int, growth: float = 1.5, max_full: int = 10) -> bool:
    return full_blocks >= max_full or now >= math.ceil(growth * indexed_at_last)


def split_hosts(used: DataFrame, slack: float = 2.0) -> DataFrame:
    """(block_id, host): for each full block a host with room for its overflow, emptiest first (k rows).

    ``used``: (block_id, base, size)."""
    s = used.withColumn("slot", F.ceil(F.col("base") * slack))
    full = s.filter("size > slot").withColumn("r", F.row_number().over(Window.orderBy(F.desc(F.col("size") - F.col("slot")), "block_id")))
    room = s.filter("size <= slot").withColumn("r", F.row_number().over(Window.orderBy(F.desc(F.col("slot") - F.col("size")), "block_id"))).select("r", F.col("block_id").alias("host"))
    return full.join(room, "r", "left").select("block_id", "host")
