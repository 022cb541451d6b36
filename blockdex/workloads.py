"""Experiment runners: each returns rows (workload, config, metric, value).

Counted metrics are the same at every run; seconds and rates are of the machine at hand.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from math import floor

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import formulas
from .functions.codes import gamma_encode, vbyte_encode
from .functions.md5 import TOGETHER, Places
from .functions.text import keep_share, occurrences, words
from .operators import accumulate, build, measures, ranks, splitters, vocabulary
from .operators.build import BuildSpec
from .scratch import materialise, path as scratch_path, running_total
from .sources.collections import collection, table

Row = tuple[str, str, str, float]
RUNNERS: dict[str, Callable[..., list[Row]]] = {}


def runner(f):
    RUNNERS[f.__name__.split("_")[0]] = f
    return f


def run(name: str, spark: SparkSession, sf_dir: str, **params) -> DataFrame:
    """Rows of one workload, ``w02`` to ``w14``."""
    rows = [(name, c, m, float(v)) for _, c, m, v in RUNNERS[name](spark, sf_dir, **params)]
    return spark.createDataFrame(rows, "workload string, config string, metric string, value double")


def _timed(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select("doc_id", "text", "n_chars")


# ---- sampling --------------------------------------------------------------------


@runner
def w02_sampling_time(spark, d, samples=(1_000, 10_000, 100_000), passages=(50, 250, 500), keep=0.1) -> list[Row]:
    """Seconds and sampled occurrences of passage sampling, and of a random sample of the same size."""
    docs, out = _docs(spark, d), []
    n = measures.token_counts(docs).agg(F.sum("n")).first()[0] or 1
    for m in samples:
        began = time.perf_counter()
        got = splitters.random_sample(occurrences(docs), min(1.0, m / n)).count()
        out += [("w02", f"random {m}", "seconds", time.perf_counter() - began), ("w02", f"random {m}", "sampled", got)]
        for p in passages:
            began = time.perf_counter()
            got = splitters.passage_sample(docs, 1, m, p, keep).count()
            out += [("w02", f"passages {p} of {m}", "seconds", time.perf_counter() - began), ("w02", f"passages {p} of {m}", "sampled", got)]
    return out


def split_quality(sample: DataFrame, vocab: DataFrame, k: int, a: float, config: list[str]) -> DataFrame:
    """Per configuration: blocks, deviation_pct, max_ratio and over (blocks above ``a`` ideal ones).

    ``sample`` has the configuration's columns, word and cf (sampled occurrences).  All configurations are cut in one job: a
    cut is a word, and a block's size the difference of running counts at neighbouring cuts.  Running counts of
    a configuration are those over all of them less the ones before it, so a large one is many ranges."""
    cum = materialise(splitters.cumulative(vocab), "cum")
    n = cum.agg(F.max("cum")).first()[0] or 0
    per = materialise(running_total(sample.groupBy(*config, "word").agg(F.sum("cf").alias("cf")), [*config, "word"], "cf"), "per")
    whole = per.groupBy(*config).agg(F.sum("cf").alias("sampled"))
    whole = whole.select(*config, F.floor(F.col("sampled") / k).alias("s"), (F.sum("sampled").over(Window.orderBy(*config)) - F.col("sampled")).alias("earlier"))
    run = per.join(F.broadcast(whole), config).withColumn("cum", F.col("cum") - F.col("earlier"))
    reached = lambda c: F.least(F.floor(c / F.greatest("s", F.lit(1))), F.lit(k - 1))
    cuts = run.filter((F.col("s") == 0) | (reached(F.col("cum")) > reached(F.col("cum") - F.col("cf"))))
    at = cuts.join(cum.select("word", (F.col("cum") - F.col("cf")).alias("before")), "word").select(*config, "before").filter("before > 0")
    first = whole.select(*config, F.lit(0).cast("bigint").alias("before"))
    ends = first.unionByName(at)
    o = Window.partitionBy(*config).orderBy("before")
    sizes = ends.select(*config, (F.coalesce(F.lead("before").over(o), F.lit(n)) - F.col("before")).alias("size"))
    ideal = n / k
    return sizes.groupBy(*config).agg(F.count(F.lit(1)).alias("blocks"), F.round(100 * F.sqrt(F.avg(F.pow(F.col("size") - F.lit(ideal), F.lit(2)))) / ideal, 4).alias("deviation_pct"), F.round(F.max("size") / ideal, 4).alias("max_ratio"), F.count_if(F.col("size") > a * ideal).alias("over"))


def random_counts(docs: DataFrame, rates: tuple[float, ...], seeds: int) -> DataFrame:
    """(rate, seed, word, cf): occurrences that each seed's hash of ``seed/doc_id/pos`` puts below each rate, one row a word and batch.

    One hash of an occurrence and seed serves all rates, and only counts leave a task.  A document without id is in no sample."""
    tops = [(r, floor(r * 1_000_000 + 0.5)) for r in sorted(set(map(float, rates)))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            names = [str(x).encode() for x in b.column(0).to_pylist()]
            lengths = np.asarray(pa.compute.list_value_length(b.column(1)).to_numpy(zero_copy_only=False), np.int64)
            words_of = b.column(1).flatten().dictionary_encode()
            if not len(words_of):
                continue
            number, of = words_of.indices.to_numpy(), np.repeat(np.arange(len(names)), lengths)
            pos = np.arange(len(of)) - np.repeat(np.cumsum(lengths) - lengths, lengths) + 1
            wide = np.fromiter(map(len, names), np.int64, len(names))
            written = np.array(names).view(np.uint8).reshape(len(names), -1)
            digits = np.searchsorted(10 ** np.arange(1, 18), pos, "right") + 1
            shape = wide[of] * 32 + digits
            kept: list[list] = [[] for _ in range(seeds)]
            for form in np.unique(shape).tolist():
                same = np.flatnonzero(shape == form)
                for at in range(0, len(same), TOGETHER):
                    now = same[at : at + TOGETHER]
                    places = Places(written[of[now], : form // 32], pos[now], form % 32)
                    for seed in range(seeds):
                        u = (places.heads(seed) % np.uint64(1_000_000)).astype(np.int64)
                        low = np.flatnonzero(u < tops[-1][1])
                        kept[seed].append((u[low], number[now[low]]))
            for seed, parts in enumerate(kept):
                u, num = (np.concatenate(x) for x in zip(*parts, strict=True))
                for rate, top in tops:
                    used, n = np.unique(num[u < top], return_counts=True)
                    yield pa.record_batch([pa.array(np.full(len(used), rate)), pa.array(np.full(len(used), seed), pa.int32()), words_of.dictionary.take(pa.array(used)), pa.array(n, pa.int64())], names=["rate", "seed", "word", "cf"])

    src = docs.filter("doc_id is not null").select(F.col("doc_id").cast("bigint").alias("doc_id"), words(F.col("text")).alias("w"))
    return src.mapInArrow(run, "rate double, seed int, word string, cf bigint")


def random_splits(spark, d, rates=(0.006, 0.012, 0.12), seeds=20, k=64, a=1.5) -> DataFrame:
    """Quality of random samples, every seed and rate in one job."""
    docs = build.spread(collection(spark, d))
    vocab = occurrences(docs).groupBy("word").agg(F.count(F.lit(1)).alias("cf"))
    return split_quality(materialise(random_counts(docs, rates, seeds), "sample"), vocab, k, a, ["rate", "seed"])


def passage_splits(spark, d, rates=(0.006, 0.012, 0.12), seeds=20, k=64, a=1.5, passages=500, keep=0.1) -> DataFrame:
    """Quality of passage samples of the same sizes, every seed and rate in one job."""
    docs = _docs(spark, d)
    occ = occurrences(build.spread(docs))
    vocab = materialise(vocabulary.frequencies(occ), "vocab")
    n = vocab.agg(F.sum("cf")).first()[0] or 0
    sample = None
    for r in rates:
        for s in range(seeds):
            one = splitters.passage_sample(docs, k, max(1, round(r * n / k)), passages, keep, s).select(F.lit(float(r)).alias("rate"), F.lit(s).alias("seed"), "word", F.lit(1).cast("bigint").alias("cf"))
            sample = one if sample is None else sample.unionByName(one)
    return split_quality(materialise(sample, "passages"), vocab, k, a, ["rate", "seed"])


@runner
def w03_random_or_passages(spark, d, **params) -> list[Row]:
    """Mean deviation over the seeds, random against passages, at each rate."""
    out = []
    for name, f in (("random", random_splits), ("passages", passage_splits)):
        for r in f(spark, d, **params).groupBy("rate").agg(F.avg("deviation_pct").alias("dev"), F.avg("max_ratio").alias("top")).orderBy("rate").collect():
            out += [("w03", f"{name} {r['rate']}", "deviation_pct", r["dev"]), ("w03", f"{name} {r['rate']}", "max_ratio", r["top"])]
    return out


# ---- accumulation and coding -------------------------------------------------------


@runner
def w05_accumulation_rate(spark, d, n=1_000_000, lists=100_000, alphas=(1.0, 1.1, 1.2)) -> list[Row]:
    """MiB/s (4 bytes a posting) of gathering occurrences by list: one level, two levels, sorting."""
    out = []
    for alpha in alphas:
        t = materialise(accumulate.zipf_trace(spark, n, lists, alpha).select(F.col("list_id").cast("string").alias("word"), F.col("seq").alias("doc_id"), F.lit(1).alias("pos")), "zipf")
        for name, df in (("sort", accumulate.invert_by_sort(t)), ("one level", accumulate.accumulate_inverted(t, levels=1)), ("two levels", accumulate.accumulate_inverted(t, levels=2))):
            out.append(("w05", f"alpha {alpha} {name}", "mib_per_s", n * 4 / (1 << 20) / _timed(df)))
        top = t.groupBy("word").agg(F.count(F.lit(1)).alias("c")).agg(F.max("c"), F.count(F.lit(1))).first()
        out += [("w05", f"alpha {alpha}", "largest_list", top[0]), ("w05", f"alpha {alpha}", "lists", top[1])]
    return out


@runner
def w06_coding_rate(spark, d, k=200) -> list[Row]:
    """MiB/s (4 bytes a posting) of one task's word ranks, exact and by last use, and of gap codes."""
    docs = _docs(spark, d)
    ix = build.build(docs, scratch_path(spark, "index"), BuildSpec(k=k, passages=500))
    big = ix.postings().groupBy("block_id").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "block_id").limit(1).collect()
    if not big:
        return []
    p = ix.postings([big[0]["block_id"]]).select("doc_id", "pos", "word_id").orderBy("doc_id", "pos").limit(2_000_000).toPandas()
    word, pos = p["word_id"].to_numpy(), p["pos"].to_numpy(np.int64)

    def exact():
        ids, back, n = np.unique(word, return_inverse=True, return_counts=True)
        rank = np.empty(len(ids), np.int64)
        rank[np.argsort(-n, kind="stable")] = np.arange(1, len(ids) + 1)
        return rank[back]

    def last_use():
        ids, last = np.unique(word[::-1], return_index=True)
        rank = np.empty(len(ids), np.int64)
        rank[np.argsort(last, kind="stable")] = np.arange(1, len(ids) + 1)
        return rank[np.searchsorted(ids, word)]

    out = []
    for name, f in (("exact ranks", exact), ("ranks by last use", last_use), ("gamma gaps", lambda: gamma_encode(pos + 1)), ("variable-byte gaps", lambda: vbyte_encode(pos))):
        began = time.perf_counter()
        f()
        out.append(("w06", name, "mib_per_s", len(word) * 4 / (1 << 20) / (time.perf_counter() - began)))
    return out


# ---- builds --------------------------------------------------------------------------


def _built(spark, docs, **spec) -> tuple[float, build.BlockIndex]:
    began = time.perf_counter()
    ix = build.build(docs, scratch_path(spark, "index"), BuildSpec(**{"passages": 500} | spec))
    return time.perf_counter() - began, ix


@runner
def w11_build_sizes(spark, d, shares=(25, 50, 100), k=200) -> list[Row]:
    """Seconds and postings of the three builders on shares of the documents."""
    docs, out = _docs(spark, d), []
    for share in shares:
        part = docs.filter(F.pmod("doc_id", F.lit(4)) < share // 25)
        for mode in ("inplace", "merge"):
            s, ix = _built(spark, part, k=k, mode=mode)
            out += [("w11", f"{mode} {share} %", "seconds", s), ("w11", f"{mode} {share} %", "postings", sum(r["postings"] for r in ix.commits))]
        began = time.perf_counter()
        lists = accumulate.inverted_lists(occurrences(build.spread(part)))
        at = scratch_path(spark, "inverted")
        lists.repartitionByRange("word").sortWithinPartitions("word", "doc_id").write.parquet(at)
        out.append(("w11", f"inverted {share} %", "seconds", time.perf_counter() - began))
        out.append(("w11", f"inverted {share} %", "postings", spark.read.parquet(at).agg(F.coalesce(F.sum("tf"), F.lit(0))).first()[0]))
    return out


@runner
def w12_phases(spark, d, k=200) -> list[Row]:
    """Seconds of sampling, parsing, gathering with coding, and writing, each phase with what it needs before it taken off."""
    docs, spec = _docs(spark, d), BuildSpec(k=k, passages=500)
    began = time.perf_counter()
    bounds = materialise(build.choose_boundaries(docs, spec), "bounds")
    sample = time.perf_counter() - began
    dealt = build.spread(docs)
    parse = _timed(dealt.select(words(F.col("text"))))
    code = _timed(build.code_documents(dealt, bounds, spec))
    began = time.perf_counter()
    build.write_segments(build.code_documents(dealt, bounds, spec), scratch_path(spark, "index"), 0)
    write = time.perf_counter() - began
    return [("w12", c, "seconds", v) for c, v in (("sample", sample), ("parse", parse), ("accumulate and compress", max(0.0, code - parse)), ("write", max(0.0, write - code)))]


def _run_table(spark, d, k: int, memories: tuple[int, ...]) -> list[tuple[int, int, int, int]]:
    """(memory, runs, seeks, postings) of a build with documents in order, for every memory limit from one count."""
    docs = collection(spark, d)
    occ = occurrences(build.spread(docs))
    v = materialise(vocabulary.frequencies(occ), "vocab")
    bounds = materialise(splitters.from_counts(v, k), "bounds")
    per = splitters.assign_by_search(occ, bounds).groupBy("doc_id", "block_id").agg(F.count(F.lit(1)).alias("n"))
    per = materialise(per, "per_doc")
    cum = materialise(running_total(docs.join(per.groupBy("doc_id").agg(F.sum("n").alias("n")), "doc_id", "left").select("doc_id", F.coalesce("n", F.lit(0)).alias("n")), ["doc_id"], "n").select("doc_id", (F.col("cum") - F.col("n")).alias("before")), "cum")
    asked = F.explode(F.array(*[F.lit(m).cast("bigint") for m in memories])).alias("memory")
    placed = per.join(cum, "doc_id").select("block_id", "n", "before", asked).withColumn("run", F.floor(F.col("before") / F.col("memory")))
    seg = placed.groupBy("memory", "run", "block_id").agg(F.sum("n").alias("n"))
    rows = seg.groupBy("memory").agg(F.countDistinct("run").alias("runs"), F.count(F.lit(1)).alias("seeks"), F.sum("n").alias("postings")).collect()
    return [(r["memory"], r["runs"], r["seeks"], r["postings"]) for r in rows]


def memory_sweep(spark, d, memories=(10_000, 20_000, 50_000, 100_000), k=200) -> DataFrame:
    """(memory, runs, seeks, postings), counted."""
    return spark.createDataFrame(sorted(_run_table(spark, d, k, memories)), "memory bigint, runs bigint, seeks bigint, postings bigint")


@runner
def w13_memory(spark, d, memories=(10_000, 20_000, 50_000, 100_000), k=200, disks=((150.0, 0.0046), (50.0, 0.020))) -> list[Row]:
    """Modelled disk seconds (4 bytes a posting) in place and by merging over memory limits, with counted runs and seeks."""
    out = []
    for m, runs, seeks, n in sorted(_run_table(spark, d, k, memories)):
        mb = n * 4 / 1e6
        for rate, seek in disks:
            cfg = f"memory {m} at {rate:g} MB/s"
            out += [("w13", cfg, "inplace_s", mb / rate + seeks * seek), ("w13", cfg, "merge_s", 3 * mb / rate + formulas.ceil(runs * runs) * seek)]
        out += [("w13", f"memory {m}", "runs", runs), ("w13", f"memory {m}", "seeks", seeks)]
    return out


@runner
def w14_blocks_and_memory(spark, d, ks=(200, 400, 800, 1600), memories=(20_000, 100_000)) -> list[Row]:
    """Build seconds over numbers of blocks and memory limits."""
    docs, out = _docs(spark, d), []
    for m in memories:
        for k in ks:
            s, ix = _built(spark, docs, k=k, memory=m)
            out += [("w14", f"k {k} memory {m}", "seconds", s), ("w14", f"k {k} memory {m}", "segments", sum(r["segments"] for r in ix.commits))]
    return out


# ---- the other tables' figures -----------------------------------------------------


def deviations(spark, d, ks=(64, 200, 2000)) -> DataFrame:
    """(collection, k, blocks, deviation_pct, max_ratio) of full-pass boundaries on three collections; a k of 0 stands for the rule of a fifth of the documents."""
    out = None
    for name in ("documents", "pages", "conversations"):
        docs = collection(spark, d, name)
        v = materialise(vocabulary.frequencies(occurrences(build.spread(docs))), "vocab")
        cum = materialise(splitters.cumulative(v), "cum")
        n, n_docs = cum.agg(F.max("cum")).first()[0] or 0, docs.count()
        for k in (*ks, 0):
            real = k or formulas.blocks_for(n, n_docs)
            sizes = cum.groupBy(F.floor((F.col("cum") - F.col("cf")) * real / n).alias("b")).agg(F.sum("cf").alias("size"), F.max("cf").alias("top_cf"))
            row = measures.deviation(sizes, real, n).select(F.lit(name).alias("collection"), F.lit(k).alias("rule"), F.lit(real).cast("bigint").alias("k"), "blocks", "deviation_pct", "max_ratio")
            out = row if out is None else out.unionByName(row)
    return out


def miss_sweep(spark, postings: DataFrame, k: int, sets=(4, 16, 64)) -> DataFrame:
    """(sets, one_level, group_level, block_level): misses of a two-way cache for one level of lists, and for the two levels."""
    span = build.group_span(k, 2)
    t = materialise(accumulate.trace(postings), "trace")
    out = None
    for s in sets:
        one = accumulate.cache_two_way(t, s, 2).select(F.lit(s).alias("sets"), "accesses", F.col("misses").alias("one_level"))
        groups = accumulate.cache_two_way(t.withColumn("list_id", F.floor(F.col("list_id") / span)), s, 2).select(F.col("misses").alias("group_level"))
        # the second level reads group after group: its accesses come in group order
        again = t.withColumn("seq", F.floor(F.col("list_id") / span) * F.lit(1 << 50) + F.col("seq"))
        blocks = accumulate.cache_two_way(again, s, 2).select(F.col("misses").alias("block_level"))
        row = one.crossJoin(F.broadcast(groups)).crossJoin(F.broadcast(blocks))
        out = row if out is None else out.unionByName(row)
    return out


def touch_shares(index: build.BlockIndex, sampled: int, relocated_share: float) -> DataFrame:
    """(what, share): postings that a build touches on disk once, again by sampling, and again by relocation."""
    n = max(1, sum(r["postings"] for r in index.commits))
    rows = [("sampled", round(sampled / n, 6)), ("relocated", round(relocated_share, 6)), ("once", round(max(0.0, 1 - sampled / n - relocated_share), 6))]
    return index.spark.createDataFrame(rows, "what string, share double")


def sample_keep(share: float, seed: int):
    return keep_share(share, seed, F.col("doc_id"), F.col("pos"))


def bits_by_k(spark, d, ks=(64, 200, 1000)) -> DataFrame:
    """(k, n, exact_bits, mtf_bits, refined_bits): word codes over numbers of blocks."""
    occ = occurrences(build.spread(collection(spark, d)))
    v = materialise(vocabulary.frequencies(occ), "vocab")
    out = None
    for k in ks:
        b = materialise(splitters.from_counts(v, k), "bounds")
        p = materialise(splitters.postings(occ, b, vocabulary.word_id()), "postings")
        one = ranks.by_frequency(p).agg(F.sum("n").alias("n"), ranks.rank_bits(p).alias("exact_bits"))
        mtf, refined = (r.agg(ranks.rank_bits(r).alias(c)) for r, c in ((ranks.by_last_use(p), "mtf_bits"), (ranks.by_sample_then_use(p), "refined_bits")))
        row = one.crossJoin(F.broadcast(mtf)).crossJoin(F.broadcast(refined)).select(F.lit(k).cast("bigint").alias("k"), "*")
        out = row if out is None else out.unionByName(row)
    return out
