"""Building, storing and reading a block index.

A build reads the texts once.  Boundaries come from passages of few documents; then every
task tokenises its documents, gathers postings up to the memory limit, and codes them
block by block: that is a run.  Only coded bytes move, once, to their block group's folder.  A segment (one run's
part of one block) also carries its own vocabulary fragment in columns that queries do not
read; the vocabulary is made from these fragments, so no second pass over texts is needed.

An index folder holds, by batch (0 is the build, others are appended):

* ``segments`` in folders by block group, ``vocabulary``, ``docs`` (ids only) and ``boundaries``;
* ``commits``, one row a batch, written last.  What has no commit is not seen, and a retry overwrites it.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator
from dataclasses import dataclass
from hashlib import md5

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.codes import gamma_decode, gamma_encode, gamma_encode_cut, vbyte_decode, vbyte_encode
from ..functions.formulas import plan_sample
from ..functions.md5 import ids60
from ..functions.text import occurrences, words
from ..scratch import BATCH_BYTES, materialise, path as scratch_path, running_total, setting
from . import splitters, vocabulary
from .accumulate import width

SEGMENT = "block_group int, block_id int, run_id bigint, doc_lo bigint, doc_hi bigint, n_docs bigint, n_postings bigint, docs binary, freqs binary, gaps binary, ranks binary, codebook array<bigint>, doc_bits bigint, freq_bits bigint, gap_bits bigint, rank_bits bigint"
#: A segment's vocabulary fragment: its words in order, with their occurrences and documents in the run.
FRAGMENT = "words array<string>, cfs array<bigint>, dfs array<bigint>"
POSTING = "block_id int, run_id bigint, doc_id bigint, pos int, word_id bigint"
#: A run's id is its batch, its task and its number in the task.
BATCH_SHIFT, TASK_SHIFT = 40, 16
COLUMNS = [c.split()[0] for c in SEGMENT.split(", ")]


@dataclass(frozen=True)
class BuildSpec:
    """memory: postings a task holds before it writes a run; levels: of accumulation; boundaries: from an
    ``area`` sample, a ``random`` one (share of all occurrences) or a ``full`` pass, which reads texts twice;
    layout: ``by_document`` codes before anything moves, ``by_block`` moves postings to their block group first;
    grouped: documents and positions wait for the flush in variable-byte groups, not as plain numbers;
    ids: hash60 (portable) or hash64 (Spark's own); dense ids need a dictionary and are made by ``vocabulary.dense_ids``."""

    k: int = 200
    memory: int = 2_000_000
    levels: int = 2
    share: float = 0.1
    mode: str = "inplace"
    seed: int = 42
    ids: str = "hash60"
    boundaries: str = "area"
    passages: int = 5000
    keep: float = 0.1
    slack: float = 1.5
    layout: str = "by_document"
    grouped: bool = False

    def __post_init__(self):
        for name, value, known in (("mode", self.mode, ("inplace", "merge")), ("ids", self.ids, ("hash60", "hash64")), ("boundaries", self.boundaries, ("area", "random", "full")), ("layout", self.layout, ("by_document", "by_block"))):
            if value not in known:
                raise ValueError(f"{name} is one of {known}, not {value!r}")


def runs(docs: DataFrame, memory: int, counts: DataFrame | None = None) -> DataFrame:
    """(doc_id, run_id): documents in order, cut where the postings before one pass a multiple of ``memory``.

    ``counts`` (doc_id, n) spares the counting of words."""
    counts = counts if counts is not None else docs.select("doc_id", F.size(words(F.col("text"))).cast("bigint").alias("n"))
    cum = running_total(counts, ["doc_id"], "n")
    return cum.select("doc_id", F.floor((F.col("cum") - F.col("n")) / memory).cast("int").alias("run_id"))


# ---- coding ------------------------------------------------------------------


def encode_run(block: int, doc: np.ndarray, pos: np.ndarray, word: np.ndarray) -> dict:
    """Four coded streams of one block of one run; arrays sorted by (doc, pos)."""
    d, first, freq = np.unique(doc, return_index=True, return_counts=True)
    gap = np.diff(pos, prepend=0)
    gap[first] = pos[first]
    # the place of a word in the move-to-front list is decided by its last use
    ids, back = np.unique(word[::-1], return_index=True)
    order = np.argsort(back, kind="stable")
    book = ids[order]
    rank_of = np.empty(len(ids), np.int64)
    rank_of[order] = np.arange(1, len(ids) + 1)
    ranks = rank_of[np.searchsorted(ids, word)]
    coded = {name: gamma_encode(v) for name, v in (("doc", np.diff(d, prepend=d[0] - 1)), ("freq", freq), ("gap", gap + 1), ("rank", ranks))}
    return {"block_id": block, "doc_lo": int(d[0]), "doc_hi": int(d[-1]), "n_docs": len(d), "n_postings": len(doc), "docs": coded["doc"][0], "freqs": coded["freq"][0], "gaps": coded["gap"][0], "ranks": coded["rank"][0], "codebook": book.tolist(), **{f"{k}_bits": v[1] for k, v in coded.items()}}


def decode_run(s) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc, pos, word) of one segment row."""
    d = np.cumsum(gamma_decode(s["docs"], s["doc_bits"], s["n_docs"])) + s["doc_lo"] - 1
    freq = gamma_decode(s["freqs"], s["freq_bits"], s["n_docs"])
    gap = gamma_decode(s["gaps"], s["gap_bits"], s["n_postings"]) - 1
    total = np.cumsum(gap)
    start = np.cumsum(freq) - freq
    pos = total - np.repeat(total[start] - gap[start], freq)
    rank = gamma_decode(s["ranks"], s["rank_bits"], s["n_postings"])
    return np.repeat(d, freq), pos, np.asarray(s["codebook"], np.int64)[rank - 1]


def group_span(k: int, levels: int) -> int:
    """Neighbouring blocks in one group: what the first of ``levels`` levels tells apart."""
    return width(k, levels) ** (levels - 1) if levels > 1 else 1


def encode(postings: DataFrame, k: int, levels: int = 2) -> DataFrame:
    """Segments of postings (block_id, run_id, doc_id, pos, word_id), without vocabulary fragments.

    One task call codes all blocks of a group of a run, so its size is bounded by the
    memory limit however large a block grows, and many small blocks share a call."""
    span = group_span(k, levels)

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["block_id", "doc_id", "pos", "word_id"], kind="stable")
        block, doc, pos, word = (rows[c].to_numpy(np.int64) for c in ("block_id", "doc_id", "pos", "word_id"))
        cut = np.flatnonzero(np.diff(block)) + 1
        out = [encode_run(int(block[a]), doc[a:b], pos[a:b], word[a:b]) for a, b in zip(np.r_[0, cut], np.r_[cut, len(block)], strict=True)]
        return pd.DataFrame(out).assign(block_group=int(key[1]), run_id=int(key[0]))[COLUMNS]

    grouped = postings.withColumn("block_group", F.floor(F.col("block_id") / span).cast("int"))
    return grouped.groupBy("run_id", "block_group").applyInPandas(run, SEGMENT)


def decode(segments: DataFrame) -> DataFrame:
    """Postings (block_id, run_id, doc_id, pos, word_id) of segments, each run for itself."""

    def run(batches):
        for b in batches:
            for s in b.to_dict("records"):
                d, p, w = decode_run(s)
                yield pd.DataFrame({"block_id": s["block_id"], "run_id": s["run_id"], "doc_id": d, "pos": p, "word_id": w})

    return segments.select(*COLUMNS[1:]).mapInPandas(run, POSTING)


def portable_id(word: str) -> int:
    """The 60-bit word id of ``functions.text.hash60``."""
    return int(md5(word.encode()).hexdigest()[:15], 16)


class RunBuffer:
    """Postings of the run a task is gathering.

    Words are numbered as they come, and block and id are found once for each.  With
    ``grouped``, documents and positions are kept as variable-byte gaps, one group for each batch of documents,
    and are coded again, by block, at the flush; word numbers stay as they are."""

    def __init__(self, lows: list[str], span: int, grouped: bool):
        self.lows, self.span, self.grouped = lows, span, grouped
        self.reset()

    def reset(self) -> None:
        self.number: dict[str, int] = {}
        self.groups: list[tuple] = []
        self.df = np.zeros(0, np.int64)
        self.n = 0

    def add(self, docs: np.ndarray, lengths: np.ndarray, flat: pa.Array, given: np.ndarray | None = None) -> None:
        """Documents with their words in order; ``given`` are positions other than 1, 2, ..."""
        if not len(flat):
            return
        d = flat.dictionary_encode()
        number = self.number
        here = np.fromiter((number.setdefault(w, len(number)) for w in d.dictionary.to_pylist()), np.int64)
        num = here[d.indices.to_numpy()]
        row = np.repeat(np.arange(len(docs)), lengths)
        pos = np.arange(len(num)) - np.repeat(np.cumsum(lengths) - lengths, lengths) + 1 if given is None else given
        used = np.unique(row * len(number) + num) % len(number)
        df = np.bincount(used, minlength=len(number))
        df[: len(self.df)] += self.df
        self.df = df
        if self.grouped:
            self.groups.append((vbyte_encode(docs.astype(np.int64)), vbyte_encode(lengths), vbyte_encode(pos), num.astype(np.int32)))
        else:
            self.groups.append((docs, lengths, pos, num))
        self.n += len(num)

    def segments(self, run_id: int) -> pa.RecordBatch:
        """The coded run, and an empty buffer."""
        if self.grouped:
            self.groups = [(vbyte_decode(a), vbyte_decode(b), vbyte_decode(c), d) for a, b, c, d in self.groups]
        docs, lengths, pos, num = (np.concatenate([g[k] for g in self.groups]) for k in range(4))
        out = segment_rows(np.repeat(docs, lengths), pos, num.astype(np.int64), list(self.number), self.df, self.lows, self.span, run_id)
        self.reset()
        return out


_ARROW = {"int": pa.int32(), "bigint": pa.int64(), "binary": pa.binary(), "array<bigint>": pa.list_(pa.int64()), "array<string>": pa.list_(pa.string())}
FULL = f"{SEGMENT}, {FRAGMENT}"
_FIELDS = [tuple(c.split()) for c in FULL.split(", ")]


#: Postings of neighbouring segments that are coded together; a larger segment is coded alone.
CODED_POSTINGS = 1 << 18


def _lists(values: pa.Array, sizes: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(sizes)), pa.int32()), values)


def encode_runs(block: np.ndarray, doc: np.ndarray, pos: np.ndarray, num: np.ndarray, id_of: np.ndarray) -> dict[str, pa.Array]:
    """Columns of what ``encode_run`` gives for every block, all blocks at once.

    Arrays are in order of (block, doc, pos), every word is in one block, and ``id_of`` has the ids of the
    words' numbers."""
    n = len(block)
    opens = np.append(True, block[1:] != block[:-1])
    starts = np.flatnonzero(opens)
    stops = np.append(starts[1:], n)
    fresh = np.append(True, doc[1:] != doc[:-1]) | opens
    first = np.flatnonzero(fresh)
    d = doc[first]
    heads = np.searchsorted(first, starts)
    tails = np.append(heads[1:], len(first))
    gap = np.diff(pos, prepend=0)
    gap[first] = pos[first]
    step = np.diff(d, prepend=0)
    step[heads] = 1
    # a block's words in order of their last uses, latest first: a last use is mirrored inside its block
    used, back = np.unique(num, return_inverse=True)
    place = np.empty(len(used), np.int64)
    place[back] = np.arange(n)
    of = np.searchsorted(starts, place, "right") - 1
    place = starts[of] + stops[of] - 1 - place
    order = np.argsort(place)
    n_words = np.bincount(of, minlength=len(starts))
    rank = np.empty(len(used), np.int64)
    rank[order] = np.arange(1, len(used) + 1) - np.repeat(np.cumsum(n_words) - n_words, n_words)
    out = {"block_id": pa.array(block[starts], pa.int32()), "doc_lo": pa.array(doc[starts]), "doc_hi": pa.array(doc[stops - 1]), "n_docs": pa.array(tails - heads), "n_postings": pa.array(stops - starts), "codebook": _lists(pa.array(id_of[used[order]]), n_words)}
    for name, v, at in (("doc", step, heads), ("freq", np.diff(first, append=n), heads), ("gap", gap + 1, starts), ("rank", rank[back], starts)):
        data, offsets, bits = gamma_encode_cut(v, at)
        out[f"{name}s"] = pa.Array.from_buffers(pa.binary(), len(at), [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(data)])
        out[f"{name}_bits"] = pa.array(bits)
    return out


def segment_rows(doc: np.ndarray, pos: np.ndarray, num: np.ndarray, names: list[str], df: np.ndarray, lows: list[str], span: int, run_id: int) -> pa.RecordBatch:
    """Segments, with fragments, of postings whose words are places in ``names``; every name has a posting.

    Postings are put in order of block only: within one they stay in the order of documents,
    and words are never sorted but for the fragment."""
    # ranges of words are blocks, so the fragments of all blocks are the names in order
    by_name = np.asarray(sorted(range(len(names)), key=names.__getitem__), np.int64)
    ordered = [names[x] for x in by_name.tolist()]
    in_order = np.searchsorted([bisect_left(ordered, x) for x in lows[1:]], np.arange(len(names)), "right")
    block_of = np.empty(len(names), np.int64)
    block_of[by_name] = in_order
    id_of = ids60(names)
    cf = np.bincount(num, minlength=len(names))
    step = np.diff(doc)
    if ((step < 0) | ((step == 0) & (np.diff(pos) < 0))).any():
        order = np.lexsort((pos, doc))
        doc, pos, num = doc[order], pos[order], num[order]
    block = block_of[num]
    order = np.argsort(block.astype(np.uint16) if len(lows) < 1 << 16 else block, kind="stable")
    doc, pos, num, block = doc[order], pos[order], num[order], block[order]
    ends = np.append(np.flatnonzero(np.diff(block)) + 1, len(block)) if len(block) else np.zeros(0, np.int64)
    parts, a, b = [], 0, 0
    while a < len(block):
        z = int(ends[max(np.searchsorted(ends, a, "right"), np.searchsorted(ends, a + CODED_POSTINGS, "right") - 1)])
        part = encode_runs(block[a:z], doc[a:z], pos[a:z], num[a:z], id_of)
        ids = part["block_id"].to_numpy().astype(np.int64)
        y = int(np.searchsorted(in_order, ids[-1], "right"))
        mine = by_name[b:y]
        sizes = np.bincount(np.searchsorted(ids, in_order[b:y]), minlength=len(ids))
        part |= {"block_group": pa.array(ids // span, pa.int32()), "run_id": pa.array(np.full(len(ids), run_id, np.int64)), "words": _lists(pa.array(ordered[b:y], pa.string()), sizes), "cfs": _lists(pa.array(cf[mine]), sizes), "dfs": _lists(pa.array(df[mine]), sizes)}
        parts.append(part)
        a, b = z, y
    return pa.record_batch([pa.concat_arrays([part[n] for part in parts]) if parts else pa.array([], _ARROW[t]) for n, t in _FIELDS], names=[n for n, _ in _FIELDS])


def spread(docs: DataFrame) -> DataFrame:
    """``docs`` over all cores.  Input that has a split or more for each core stays as it lies; less is
    dealt by ranges of ids."""
    cores = docs.sparkSession.sparkContext.defaultParallelism
    files = docs.inputFiles()
    # a small file is read by one task, however many splits are planned
    return docs if len(files) >= 2 * cores else docs.repartitionByRange(2 * cores, "doc_id")


def code_documents(docs: DataFrame, boundaries: DataFrame, spec: BuildSpec, batch: int = 0, extra: DataFrame | None = None) -> DataFrame:
    """Segments with fragments of ``docs`` (doc_id, text) and artificial words ``extra`` (doc_id, pos, word).

    No shuffle: each task codes its own documents, a run at a time."""
    lows = splitters.starts(boundaries)
    span, memory, grouped = group_span(spec.k, spec.levels), spec.memory, spec.grouped
    none = F.lit(None).cast("array<int>")
    src = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), words(F.col("text")).alias("w"), none.alias("p"))
    if extra is not None:
        per = extra.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("pos", "word"))).alias("e"))
        src = src.unionByName(per.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("e.word").alias("w"), F.col("e.pos").cast("array<int>").alias("p")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        base, seq = (batch << BATCH_SHIFT) + (TaskContext.get().partitionId() << TASK_SHIFT), 0
        buffer = RunBuffer(lows, span, grouped)
        for b in batches:
            ids, w, p = b.column(0).to_numpy(), b.column(1), b.column(2)
            lengths = np.asarray(pa.compute.list_value_length(w).to_numpy(zero_copy_only=False), np.int64)
            plain = np.asarray(p.is_null().to_numpy(zero_copy_only=False))
            for which in (plain, ~plain):
                # parts of a batch that fit what is left of the memory limit
                at = np.flatnonzero(which)
                while len(at):
                    room = max(1, int(np.searchsorted(np.cumsum(lengths[at]), memory - buffer.n, "right")))
                    now, at = at[:room], at[room:]
                    take = pa.array(now)
                    given = None if which is plain else p.take(take).flatten().to_numpy().astype(np.int64)
                    buffer.add(ids[now], lengths[now], w.take(take).flatten(), given)
                    if buffer.n >= memory:
                        yield buffer.segments(base + seq)
                        seq += 1
        if buffer.n:
            yield buffer.segments(base + seq)

    return src.mapInArrow(run, FULL)


# ---- build -------------------------------------------------------------------


def choose_boundaries(docs: DataFrame, spec: BuildSpec, extra: DataFrame | None = None) -> DataFrame:
    """Boundaries as the spec says; artificial words are few and all take part."""
    if spec.boundaries == "full":
        occ = occurrences(docs)
        occ = occ if extra is None else occ.unionByName(extra.select("doc_id", "pos", "word"))
        return splitters.from_counts(vocabulary.frequencies(occ), spec.k)
    if spec.boundaries == "random":
        sample = splitters.random_sample(occurrences(docs), spec.share, spec.seed)
    else:
        sized = docs if "n_chars" in docs.columns else docs.withColumn("n_chars", F.length("text"))
        s = plan_sample(1e10, max(2, spec.k), spec.slack)
        sample = splitters.passage_sample(sized, spec.k, s, spec.passages, spec.keep, spec.seed)
    sample = sample.select("word")
    if extra is not None:
        sample = sample.unionByName(splitters.random_sample(extra, spec.share, spec.seed).select("word"))
    return splitters.from_sample(sample, spec.k)


def _schema(ddl: str, *more: tuple[str, T.DataType]) -> T.StructType:
    """``ddl`` with the folders' columns."""
    return T.StructType([*T.StructType.fromDDL(ddl).fields, *(T.StructField(n, t) for n, t in more)])


def write_segments(segments: DataFrame, path: str, batch: int, mode: str = "inplace") -> None:
    """One batch's segments in folders by block group.

    In place, coded bytes go to their group once.  merge writes the runs first and
    then reads them, puts them in order by block and writes them again, as the baseline does."""
    spark = segments.sparkSession
    with setting(spark, "spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES):
        if mode == "merge":
            at = scratch_path(spark, "runs")
            segments.write.parquet(at)
            back = spark.read.schema(segments.schema).parquet(at)
            placed = back.repartitionByRange("block_group", "block_id").sortWithinPartitions("block_group", "block_id", "run_id")
        else:
            placed = segments.hint("rebalance", "block_group")
        placed.write.mode("overwrite").option("compression", "zstd").partitionBy("block_group").parquet(f"{path}/segments/batch={batch}")


def write_vocabulary_of(spark: SparkSession, path: str, batch: int, spec: BuildSpec) -> None:
    """One batch's vocabulary from the fragments of its segments."""
    stored = spark.read.schema(_schema(FULL.replace("block_group int, ", ""), ("block_group", T.IntegerType()))).parquet(f"{path}/segments/batch={batch}")
    one = stored.select("block_id", F.explode(F.arrays_zip("words", "cfs", "dfs")).alias("e"))
    per = one.groupBy(F.col("e.words").alias("word"), "block_id").agg(F.sum("e.cfs").alias("cf"), F.sum("e.dfs").alias("df"))
    per = per.select("word", "cf", "df", vocabulary.word_id(spec.ids).alias("word_id"), "block_id")
    vocabulary.write_vocabulary(per, f"{path}/vocabulary/batch={batch}")


def commit(spark: SparkSession, path: str, batch: int, docs: int, segments: int, postings: int) -> None:
    """Makes a batch part of the index."""
    row = spark.createDataFrame([(docs, segments, postings)], "docs bigint, segments bigint, postings bigint")
    row.coalesce(1).write.mode("overwrite").parquet(f"{path}/commits/batch={batch}")


def counted(spark: SparkSession, path: str, batch: int) -> tuple[int, int, int]:
    seg = spark.read.schema(_schema(FULL.replace("block_group int, ", ""), ("block_group", T.IntegerType()))).parquet(f"{path}/segments/batch={batch}")
    r = seg.agg(F.count(F.lit(1)), F.coalesce(F.sum("n_postings"), F.lit(0))).first()
    return spark.read.schema("doc_id bigint").parquet(f"{path}/docs/batch={batch}").count(), r[0], r[1]


def write_batch(docs: DataFrame, path: str, spec: BuildSpec, boundaries: DataFrame, batch: int, extra: DataFrame | None = None) -> int:
    """Segments, vocabulary, document ids and at last the commit of one batch; returns its segments.

    Every part is overwritten if it is there without a commit, so a crash and a retry leave one copy."""
    spark = docs.sparkSession
    if spec.layout == "by_block":
        run_of = materialise(runs(docs, spec.memory), "runs").withColumn("run_id", F.lit(batch << BATCH_SHIFT) + F.col("run_id"))
        occ = occurrences(docs)
        occ = occ if extra is None else occ.unionByName(extra.select("doc_id", "pos", "word"))
        placed = splitters.assign_by_search(occ.join(run_of, "doc_id"), boundaries)
        coded = encode(placed.select("block_id", "run_id", "doc_id", "pos", vocabulary.word_id(spec.ids).alias("word_id")), spec.k, spec.levels)
        per = placed.groupBy("run_id", "block_id", "word", "doc_id").agg(F.count(F.lit(1)).alias("n"))
        per = per.groupBy("run_id", "block_id", "word").agg(F.sum("n").alias("cf"), F.count(F.lit(1)).alias("df"))
        frag = per.groupBy("run_id", "block_id").agg(F.array_sort(F.collect_list(F.struct("word", "cf", "df"))).alias("e"))
        frag = frag.select("run_id", "block_id", F.col("e.word").alias("words"), F.col("e.cf").alias("cfs"), F.col("e.df").alias("dfs"))
        segments = coded.join(frag, ["run_id", "block_id"]).select(*COLUMNS, "words", "cfs", "dfs")
    else:
        segments = code_documents(spread(docs), boundaries, spec, batch, extra)
        if spec.ids != "hash60":
            raise ValueError("by_document codes portable ids; use layout by_block for hash64")
    write_segments(segments, path, batch, spec.mode)
    write_vocabulary_of(spark, path, batch, spec)
    docs.select(F.col("doc_id").cast("bigint").alias("doc_id")).write.mode("overwrite").parquet(f"{path}/docs/batch={batch}")
    found = counted(spark, path, batch)
    commit(spark, path, batch, *found)
    return found[1]


def build(docs: DataFrame, path: str, spec: BuildSpec = BuildSpec(), extra: DataFrame | None = None, boundaries: DataFrame | None = None) -> BlockIndex:
    """Write an index of ``docs`` (doc_id, text) to the folder ``path``.

    Null texts have no words; an empty collection gives an index without segments."""
    chosen = boundaries if boundaries is not None else choose_boundaries(docs, spec, extra)
    chosen.coalesce(1).write.parquet(f"{path}/boundaries")
    bounds = docs.sparkSession.read.schema(chosen.schema).parquet(f"{path}/boundaries")
    write_batch(docs, path, spec, bounds, 0, extra)
    return BlockIndex(docs.sparkSession, path)


class BlockIndex:
    """A stored index, as its commits stand.  Boundaries (k rows) and commits (one row a batch) are held by the driver.

    ``recent`` are documents (doc_id, text) not written yet; queries see them, new words included."""

    def __init__(self, spark: SparkSession, path: str, recent: DataFrame | None = None):
        self.spark, self.path, self.recent = spark, path, recent
        self.commits = spark.read.schema("docs bigint, segments bigint, postings bigint, batch int").parquet(f"{path}/commits").collect()
        self.batches = sorted(r["batch"] for r in self.commits)
        read = lambda name, ddl, *more: spark.read.schema(_schema(ddl, *more, ("batch", T.IntegerType()))).parquet(f"{path}/{name}").filter(F.col("batch").isin(self.batches or [-1]))
        self.segments = read("segments", FULL.replace("block_group int, ", ""), ("block_group", T.IntegerType()))
        self.fragments = read("vocabulary", "word string, cf bigint, df bigint, word_id bigint, block_id int")
        self.docs = read("docs", "doc_id bigint")
        self.boundaries = spark.read.schema("block_id int, lo string, hi string").parquet(f"{path}/boundaries")
        self.lows = splitters.starts(self.boundaries)

    @property
    def parts(self) -> list[BlockIndex]:
        return [self]

    @property
    def vocabulary(self) -> DataFrame:
        """(word, word_id, cf, df) with one row a word: the batches' fragments are added up."""
        out = self.fragments.select("word", "word_id", "cf", "df")
        if self.recent is not None:
            out = out.unionByName(vocabulary.frequencies(self.recent_occurrences()).select("word", vocabulary.word_id().alias("word_id"), "cf", "df"))
        elif len(self.batches) < 2:
            return out
        return out.groupBy("word", "word_id").agg(F.sum("cf").alias("cf"), F.sum("df").alias("df"))

    def recent_occurrences(self) -> DataFrame:
        """Occurrences of recent documents that no commit has (inserts only)."""
        return occurrences(self.recent.join(self.docs.select("doc_id"), "doc_id", "left_anti"))

    def n_docs(self) -> int:
        return sum(r["docs"] for r in self.commits) + (0 if self.recent is None else self.recent.join(self.docs.select("doc_id"), "doc_id", "left_anti").count())

    def stored(self, blocks: list[int] | None = None) -> DataFrame:
        """Segments of some blocks: whole folders and row groups of others are not read."""
        if blocks is None:
            return self.segments
        mine = F.col("block_id").isin(blocks or [-1])
        groups = [r[0] for r in self.segments.filter(mine).select("block_group").distinct().collect()] if len(blocks) <= 64 else None
        return self.segments.filter(mine) if groups is None else self.segments.filter(F.col("block_group").isin(groups or [-1]) & mine)

    def postings(self, blocks: list[int] | None = None) -> DataFrame:
        """(block_id, doc_id, pos, word_id) as stored."""
        return decode(self.stored(blocks)).select("block_id", "doc_id", "pos", "word_id")

    def manifest(self) -> DataFrame:
        """(block_group, block_id, run_id, n_postings, bits), without reading any stream."""
        bits = sum((F.col(f"{x}_bits") for x in ("doc", "freq", "gap", "rank")), F.lit(0))
        return self.segments.select("block_group", "block_id", "run_id", "n_postings", bits.alias("bits"))


class ManyIndexes:
    """Several indexes over shares of the documents, asked as one: each answers for its own and answers are merged."""

    def __init__(self, parts: list[BlockIndex]):
        self.parts, self.spark = parts, parts[0].spark

    @property
    def vocabulary(self) -> DataFrame:
        out = self.parts[0].vocabulary
        for p in self.parts[1:]:
            out = out.unionByName(p.vocabulary)
        return out.groupBy("word", "word_id").agg(F.sum("cf").alias("cf"), F.sum("df").alias("df"))

    def n_docs(self) -> int:
        return sum(p.n_docs() for p in self.parts)


def ledger(manifest: DataFrame) -> DataFrame:
    """Counted work of a build: runs, segments written (one seek each), postings and bits."""
    return manifest.agg(F.countDistinct("run_id").alias("runs"), F.count(F.lit(1)).alias("seeks"), F.sum("n_postings").alias("postings"), F.sum("bits").alias("bits"))


def run_sizes(occ_blocks: DataFrame) -> DataFrame:
    """(run_id, block_id, postings) of rows that carry run_id and block_id."""
    return occ_blocks.groupBy("run_id", "block_id").agg(F.count(F.lit(1)).alias("postings"))


def estimated_slots(sample_sizes: DataFrame, scale: float) -> DataFrame:
    """(block_id, slot): block sizes from sampled documents, scaled to the collection, one at least."""
    return sample_sizes.select("block_id", F.greatest(F.lit(1), F.round(F.col("postings") * scale)).cast("bigint").alias("slot"))


def estimation_error(estimate: DataFrame, actual: DataFrame) -> DataFrame:
    """(block_id, slot, used, error): (estimate - actual) / actual; a block that no sampled document has is taken for one posting."""
    slot = F.coalesce("slot", F.lit(1))
    return actual.join(estimate, "block_id", "left").select("block_id", slot.alias("slot"), "used", ((slot - F.col("used")) / F.col("used")).alias("error"))


def sigma_shares(errors: DataFrame) -> DataFrame:
    """Share of errors within one, two and three standard deviations of their mean."""
    m = errors.agg(F.avg("error").alias("mean"), F.stddev_pop("error").alias("sd"))
    off = F.abs(F.col("error") - F.col("mean"))
    shares = [F.round(F.avg(F.when(off <= c * F.col("sd"), 1.0).otherwise(0.0)), 6).alias(f"within_{c}") for c in (1, 2, 3)]
    return errors.crossJoin(F.broadcast(m)).agg(F.round(F.first("mean"), 6).alias("mean"), F.round(F.first("sd"), 6).alias("sd"), *shares)


def top_share(column: str, share: float) -> Column:
    """True for rows that, largest first, hold ``share`` of the column's sum (k rows)."""
    w = Window.orderBy(F.desc(column), "block_id")
    return F.sum(column).over(w.rowsBetween(Window.unboundedPreceding, 0)) - F.col(column) < share * F.sum(column).over(Window.partitionBy())
