"""Language-model scores from a probabilistic suffix tree over words.

Symbols are the words that occur LEAST_COUNT times or more, one class for all rarer ones,
and the end of a text.  A context (up to ``depth`` symbols) is a candidate if it occurs that
often, and is retained if its next-symbol distribution diverges from that of its suffix: the
log-likelihood gain of its discounted counts must exceed a charge per count kept.  A symbol
is scored in the longest retained suffix of what precedes it.

The probability of a word is base(word) * P(symbol | context) / P(symbol), base being
the add-one unigram probability; so  score = base score + sum of context gains.

No floor rises with the input, so the tree grows with it and is never in one place.  Texts are
held in chunks of bounded size.  A chunk asks for the words, contexts and counts it meets, each
once and by hash; a slot of hashes, one of as many as the input needs, adds up what all chunks
say of its keys and answers each.  Hence a frequent key costs a row a chunk, however often it occurs.
Texts and answers lie in buckets by chunk, so only questions and answers move between rounds.
"""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import BATCH_BYTES
from .common import LOWER, UPPER, crc_bucket, materialise, scratch_path, setting, text_or_empty

#: What occurs more rarely is no symbol, no context and no kept count, whatever the size of the input.
LEAST_COUNT = 3
DISCOUNT, CHARGE, BASE_CHARGE = 0.5, 2.0, 3.0
DEPTH = 3
#: Tokens of a chunk (a longer text is a chunk by itself) and, at most about, keys asked of a slot.  A chunk sends a
#: message to each slot, so slots are few and large, and a slot adds up its keys in 2^PART_BITS parts.
CHUNK, SLOT, LEAST_SLOTS, PART_BITS = 1 << 19, 1 << 21, 32, 3
_LOWER = bytes.maketrans(UPPER.encode(), LOWER.encode())
#: Symbols that no text holds.
_RARE, _START = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD1B54A32D192ED03)
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_ROWS = "chunk bigint, kind string, slot int, data binary, sizes array<bigint>"


def _hashes(text: bytes) -> np.ndarray:
    """64-bit hash of each word and, last, of the end of the text (which no word equals)."""
    import xxhash

    words = text.translate(_LOWER).split()
    words.append(b"\n")
    return np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))


def _mix(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """64-bit hash of pairs of hashes; their order counts."""
    x = a * np.uint64(0xBF58476D1CE4E5B9) + np.uint64(0x632BE59BD9B4E019)
    x = (x ^ (x >> np.uint64(29))) + b
    for s, m in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(s))) * np.uint64(m)
    return x ^ (x >> np.uint64(31))


def _small(a: np.ndarray) -> np.ndarray:
    """Whole numbers in the least type that holds them and their negatives."""
    return a.astype(np.min_scalar_type(-int(np.abs(a).max(initial=0)) - 1))


def _firsts(codes: np.ndarray) -> np.ndarray:
    """Where each of the codes 0, 1, ..., which are numbered as they come, is met first; -1 is none."""
    top = np.maximum.accumulate(codes) if len(codes) else codes
    return np.flatnonzero(np.diff(top, prepend=-1) > 0)


def _short(a: np.ndarray) -> np.ndarray:
    """Sums without the last 16 of 52 bits: what is left is exact to 1e-11 and takes less room."""
    return (a.astype(np.float64).view(np.uint64) & np.uint64(0xFFFFFFFFFFFF0000)).view(np.float64)


def _dump(*values: np.ndarray | list) -> bytes:
    """Arrays byte plane by byte plane, and lists, compressed."""
    planes = [v if isinstance(v, list) else (v.dtype.str, np.ascontiguousarray(v).view(np.uint8).reshape(-1, v.dtype.itemsize).T.tobytes()) for v in values]
    whole = pickle.dumps(planes, 5)
    return pickle.dumps((len(whole), pa.compress(whole, codec="zstd", asbytes=True)), 5)


def _load(data: bytes) -> list:
    size, packed = pickle.loads(data)
    planes = pickle.loads(pa.decompress(packed, size, codec="zstd", asbytes=True))
    return [v if isinstance(v, list) else np.ascontiguousarray(np.frombuffer(v[1], np.uint8).reshape(np.dtype(v[0]).itemsize, -1).T).view(v[0]).ravel() for v in planes]


def _table(rows: list[tuple]) -> pa.Table:
    chunk, kind, slot, data, sizes = zip(*rows) if rows else ([], [], [], [], [])
    types = (("chunk", pa.int64(), chunk), ("kind", pa.string(), kind), ("slot", pa.int32(), slot), ("data", pa.binary(), data), ("sizes", pa.list_(pa.int64()), sizes))
    return pa.table({n: pa.array(v, t) for n, t, v in types})


def chunks(docs: DataFrame) -> DataFrame:
    """Texts t of ``docs`` (doc_id, held, t) as rows of kind 'texts': words numbered within the
    chunk; sizes are all tokens and those of training."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, helds, texts, size = [], [], [], 0

        def cut() -> pa.RecordBatch:
            lengths = np.array([len(h) for h in texts])
            x, words = pd.factorize(np.concatenate(texts))
            n = np.bincount(x)
            # the most frequent words get the least numbers, whose upper bytes need no room
            order = np.argsort(-n, kind="stable")
            x = np.argsort(order)[x]
            trained = int(lengths[~np.array(helds, bool)].sum())
            data = _dump(ids, helds, _small(lengths), words[order], x.astype(np.min_scalar_type(len(words))))
            return _table([(0, "texts", -1, data, [size, trained])]).to_batches()[0]

        for b in batches:
            for i, held, t in zip(b.column(0), b.column(1), b.column(2).cast(pa.large_binary()), strict=True):
                ids.append(i.as_py())
                helds.append(held.as_py())
                texts.append(_hashes(t.as_buffer().to_pybytes()))
                size += len(texts[-1])
                if size >= CHUNK:
                    yield cut()
                    ids, helds, texts, size = [], [], [], 0
        if texts:
            yield cut()

    rows = docs.select("doc_id", "held", "t").mapInArrow(run, _ROWS)
    return _by_chunk(rows.withColumn("chunk", F.monotonically_increasing_id()), "chunks")


def _by_chunk(df: DataFrame, tag: str) -> DataFrame:
    """``df`` written in buckets by chunk, in the shared folder: tables of one round are joined to those of another
    where they lie.  The name that Spark's writer wants for that is dropped at once; the files stay."""
    spark = df.sparkSession
    n = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    name = f"blockdex_{tag}_{uuid.uuid4().hex}"
    with setting(spark, "spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES):
        df.repartition(n, "chunk").write.bucketBy(n, "chunk").option("path", scratch_path(spark, tag)).saveAsTable(name)
    out = spark.table(name)
    spark.sql(f"drop table {name}")
    return out


def _held(texts: DataFrame, answers: list[DataFrame]) -> DataFrame:
    """One row a chunk: its texts and, in r0, r1, ..., what each round answered."""
    out = texts.select("chunk", "data")
    for k, a in enumerate(answers):
        out = out.join(a.select("chunk", F.col("answers").alias(f"r{k}")), "chunk", "left")
    return out


def _rows_of(b: pa.RecordBatch) -> Iterator[tuple[int, list[tuple[str, int, bytes]]]]:
    for r in range(b.num_rows):
        rows = [("texts", -1, b.column(1)[r].as_py())]
        for c in b.columns[2:]:
            rows += [(x["kind"], x["slot"], x["data"]) for x in c[r].as_py() or ()]
        yield b.column(0)[r].as_py(), rows
        # what was held for this chunk goes back before the next one is read
        del rows
        pa.default_memory_pool().release_unused()


class Chunk:
    """A chunk's texts, with what was answered so far.  Per depth d (0: symbols): keys[d], the
    distinct hashes of contexts with their next symbol, at[d], each token's place there (-1: not asked),
    and n[d], their totals if often enough (0 at place -1)."""

    def __init__(self, rows: list[tuple[str, int, bytes]], slots: int, root: tuple[int, int, int, int, int] | None):
        own = {}
        for kind, slot, data in sorted(rows, key=lambda r: r[:2]):
            own.setdefault(kind, []).append(data)
        self.answers, self.slots = own, slots
        self.ids, self.helds, self.lengths, self.words, self.x = _load(own.pop("texts")[0])
        self.first = np.zeros(len(self.x), bool)
        self.starts = np.cumsum(self.lengths.astype(np.int64)) - self.lengths
        self.first[self.starts] = True
        self.train = np.repeat(~np.array(self.helds, bool), self.lengths)
        if root is None:
            return
        total, distinct, symbols, frequent, texts = root
        self.count = self.answer("words", self.words)
        rare = self.count < LEAST_COUNT
        self.keys0, back = np.unique(np.append(np.where(rare, _RARE, self.words), [_RARE, _START]), return_inverse=True)
        n = np.zeros(len(self.keys0), np.int64)
        n[back[:-2]] = self.count
        n[back[-2]], n[back[-1]] = total - frequent, texts
        all_p = total + distinct + 1
        root_p = (n + 1) / all_p
        root_p[back[-2]] = max(1 - (frequent + symbols) / all_p, 1e-12)
        self.all_p = all_p
        self.keys, self.at, self.n = [self.keys0], [back[self.x]], [np.append(n, 0)]
        self.root = np.log10(root_p)[self.at[0]]
        self.gain = np.zeros(len(self.x))
        self.start = int(back[-1])
        self.nodes = (0, None)

    def base(self) -> np.ndarray:
        """log10 of each token's add-one probability."""
        return np.log10((self.count + 1) / self.all_p)[self.x]

    def ask(self, kind: str, keys: np.ndarray, *values: np.ndarray) -> Iterator[tuple]:
        """(kind, slot, data) of each slot with a key; ``answer`` puts the replies back in the order of ``keys``."""
        slot, order = self._dealt(keys)
        ends = np.flatnonzero(np.diff(slot[order].astype(np.int64), append=-1)) + 1
        for i, j in zip(np.append(0, ends[:-1]), ends) if len(keys) else ():
            own = order[i:j]
            yield kind, int(slot[own[0]]), _dump(keys[own], *(v[own] for v in values))

    def answer(self, kind: str, keys: np.ndarray) -> np.ndarray:
        got = [_load(a)[0] for a in self.answers.pop(kind, [])]
        out = np.zeros(len(keys), np.int64 if kind[0] != "s" else float)
        if len(keys):
            out[self._dealt(keys)[1]] = np.concatenate(got)
        return out

    def _dealt(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        slot = (keys % np.uint64(self.slots)).astype(np.min_scalar_type(self.slots))
        return slot, np.argsort(slot, kind="stable")

    def node(self, d: int) -> np.ndarray:
        """Place in keys[d - 1] of the context of ``d`` symbols before each token; -1: no candidate."""
        if self.nodes[0] != d:
            node = np.append(-1, self.at[d - 1][:-1])
            if d == 1:
                node[self.first] = self.start
            else:
                node[self.first | (self.n[d - 1] == 0)[node]] = -1
            self.nodes = (d, node)
        return self.nodes[1]

    def met(self, d: int) -> np.ndarray:
        """Places of the contexts of ``d`` symbols that come before some token."""
        here = np.zeros(len(self.keys[d - 1]) + 1, bool)
        here[self.node(d)] = True
        return np.flatnonzero(here[:-1])

    def open(self, d: int) -> None:
        """Number the contexts of ``d`` symbols with their next symbol.
        Only what can occur often enough is asked: context and suffix both do."""
        node = self.node(d)
        asked = node >= 0
        if d > 1:
            asked &= (self.n[d - 1] > 0)[self.at[d - 1]]
        asked = np.flatnonzero(asked)
        width = len(self.keys0)
        back, pair = pd.factorize(node[asked] * width + self.at[0][asked])
        at = np.full(len(node), -1)
        at[asked] = back
        self.at.append(at)
        of, symbol = np.divmod(pair, width)
        self.keys.append(_mix(self.keys[d - 1][of], self.keys0[symbol]))

    def trained(self, d: int) -> np.ndarray:
        """How often each of what ``open`` numbered occurs in training here."""
        at = self.at[d][self.train]
        return np.bincount(at[at >= 0], minlength=len(self.keys[d]))

    def counted(self, d: int) -> None:
        """Take the totals of what ``open`` numbered; negative ones tell that this chunk answers for the key."""
        n = self.answer(f"count{d}", self.keys[d])
        self.n.append(np.append(np.abs(n), 0))
        self.owned = np.append(n < 0, False)

    def _own(self, d: int, t: np.ndarray, node: np.ndarray) -> np.ndarray:
        return (self.n[d][self.at[d][t]] - DISCOUNT) / self.n[d - 1][node[t]]

    def sums(self, d: int) -> Iterator[tuple]:
        """Ask for the contexts of ``d`` symbols, with the sums over the kept counts this chunk answers for."""
        node = self.node(d)
        t = _firsts(self.at[d])[self.owned[:-1]]
        own, below, n = self._own(d, t, node), 10.0 ** (self.root[t] + self.gain[t]), self.n[d][self.at[d][t]]
        of, size, met = node[t], len(self.keys[d - 1]), self.met(d)
        sums = (_short(np.bincount(of, w, size)[met]) for w in (below, n * np.log(own / below)))
        counts = (_small(np.bincount(of, w, size)[met].astype(np.int64)) for w in (n, np.ones(len(n))))
        return self.ask(f"sums{d}", self.keys[d - 1][met], _small(self.n[d - 1][met]), *sums, *counts)

    def grown(self, d: int) -> None:
        """Gains of each token once the contexts of ``d`` symbols are retained or not."""
        node = self.node(d)
        met = self.met(d)
        other = np.full(len(self.keys[d - 1]) + 1, np.nan)
        other[met] = self.answer(f"sums{d}", self.keys[d - 1][met])
        kept = (~np.isnan(other))[node]
        hit = kept & (self.n[d] > 0)[self.at[d]]
        t, rest = np.flatnonzero(hit), np.flatnonzero(kept & ~hit)
        self.gain[rest] += other[node[rest]]
        self.gain[t] = np.log10(self._own(d, t, node)) - self.root[t]
        if d > 1:
            # deeper contexts go on from this depth alone
            self.keys[d - 1] = self.at[d - 1] = self.n[d - 1] = None


def _total(keys: np.ndarray, n: np.ndarray, kind: str) -> tuple[np.ndarray, list[int]]:
    back, u = pd.factorize(keys)
    first = _firsts(back)
    n = np.bincount(back, n, len(u)).astype(np.int64)
    often = n >= LEAST_COUNT
    sizes = [int((n > 0).sum()), int(often.sum()), int(n[often].sum())]
    if kind == "words":
        return n[back], sizes
    out = np.where(often, n, 0)[back]
    out[first] *= -1
    return out, sizes


def _retained(keys: np.ndarray, total: np.ndarray, was: np.ndarray, won: np.ndarray, n: np.ndarray, cells: np.ndarray) -> np.ndarray:
    """log10 factor of symbols without a kept count in each context, NaN where it does not diverge from its suffix.

    What kept counts use of a context follows from their sum and number."""
    back, u = pd.factorize(keys)
    first = _firsts(back)
    was, won, n, cells = (np.bincount(back, w, len(u)) for w in (was, won, n, cells))
    total = total[first].astype(np.float64)
    used = (n - DISCOUNT * cells) / total
    other = np.log(np.clip(1 - used, 1e-9, None) / np.clip(1 - was, 1e-9, None))
    gained = won + (total - n) * other
    return np.where(gained > BASE_CHARGE + CHARGE * cells, other / np.log(10), np.nan)[back]


def _added_up(kind: str, whole: list[np.ndarray]) -> tuple[np.ndarray, list[int] | None]:
    """What a slot answers to each of the keys ``whole[0]``, and its sizes.  Keys are independent, so parts of them are taken in turn."""
    part = (whole[0] >> np.uint64(64 - PART_BITS)).astype(np.uint8)
    out, sizes = np.zeros(len(part), float if kind[0] == "s" else np.int64), [0, 0, 0]
    for p in range(1 << PART_BITS):
        own = np.flatnonzero(part == p)
        if kind[0] == "s":
            out[own] = _retained(*(w[own] for w in whole))
        else:
            out[own], more = _total(*(w[own] for w in whole), kind)
            sizes = [x + y for x, y in zip(sizes, more, strict=True)]
    return out, None if kind[0] == "s" else sizes


def _round(held: DataFrame, step: Callable[[list[tuple]], Iterator[tuple]], tag: str) -> DataFrame:
    """(chunk, answers, sizes): what the slots answer to what ``step`` lets each chunk ask, one row a chunk."""

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for chunk, rows in _rows_of(b):
                yield from _table([(chunk, *r, None) for r in step(rows)]).to_batches()

    def answer(key: tuple, t: pa.Table) -> pa.Table:
        kind, slot = key[0].as_py(), key[1].as_py()
        rows = sorted(zip(t.column("chunk").to_pylist(), t.column("data").to_pylist(), strict=True))
        del t
        asked = [_load(data) for _, data in rows]
        chunk, ends = [c for c, _ in rows], np.cumsum([len(a[0]) for a in asked])
        del rows
        whole = [np.concatenate(c) for c in zip(*asked, strict=True)]
        del asked
        out, sizes = _added_up(kind, whole)
        data = [_dump(_short(p) if kind[0] == "s" else _small(p)) for p in np.split(out, ends[:-1])]
        return _table([(c, kind, slot, d, None if k else sizes) for k, (c, d) in enumerate(zip(chunk, data, strict=True))])

    # no later round reads this one's exchanges: their files need not stay until the session ends
    spark = held.sparkSession
    answers = held.mapInArrow(ask, _ROWS).groupBy("kind", "slot").applyInArrow(answer, _ROWS)
    n = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    sums = F.array(*[F.sum(F.col("sizes")[k]) for k in range(3)]).alias("sizes")
    one = answers.repartition(n, "chunk").groupBy("chunk").agg(F.collect_list(F.struct("kind", "slot", "data")).alias("answers"), sums)
    with setting(spark, _CLEANUP, "true"):
        return _by_chunk(one, tag)


def score_corpus(docs: DataFrame, held_out_mod: int = 7, held_out_rest: int = 2, depth: int = DEPTH) -> DataFrame:
    """Train on rows whose crc32(doc_id) mod ``held_out_mod`` is not ``held_out_rest``; score every row.

    Null text counts as empty, whose one token is its end.  An empty table gives an
    empty result.  Rows that repeat an id are scored each for itself."""
    held = F.coalesce(crc_bucket("doc_id", held_out_mod), F.lit(-1)) == held_out_rest
    src = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), held.alias("held"), text_or_empty("text").alias("t"))
    texts = chunks(src)
    tokens, total = (int(x or 0) for x in texts.agg(F.sum(F.col("sizes")[0]), F.sum(F.col("sizes")[1])).first())
    n_texts = src.filter(~F.col("held")).count()
    slots = max(LEAST_SLOTS, -(-tokens // SLOT))

    def words(rows: list[tuple]) -> Iterator[tuple]:
        c = Chunk(rows, slots, None)
        return c.ask("words", c.words, _small(np.bincount(c.x, c.train, len(c.words)).astype(np.int64)))

    known = [_round(_held(texts, []), words, "words")]
    distinct, symbols, frequent = (int(x or 0) for x in known[0].agg(*(F.sum(F.col("sizes")[k]) for k in range(3))).first())
    root = (total, distinct, symbols, frequent, n_texts)

    def to(rows: list[tuple], d: int) -> Chunk:
        """A chunk for which the counts of ``d`` depths and the contexts of one less are answered."""
        c = Chunk(rows, slots, root)
        for k in range(1, d + 1):
            c.open(k)
            c.counted(k)
            if k < d:
                c.grown(k)
        return c

    def step(d: int) -> Callable[[list[tuple]], Iterator[tuple]]:
        def run(rows: list[tuple]) -> Iterator[tuple]:
            c = to(rows, d)
            if d:
                yield from c.sums(d)
            if d < depth:
                c.open(d + 1)
                yield from c.ask(f"count{d + 1}", c.keys[d + 1], _small(c.trained(d + 1)))

        return run

    for d in range(depth + 1 if depth else 0):
        known.append(_round(_held(texts, known), step(d), f"depth{d}"))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for _, rows in _rows_of(b):
                c = to(rows, depth)
                if depth:
                    c.grown(depth)
                base, gain, seen = (np.add.reduceat(v, c.starts) for v in (c.base(), c.gain, (c.count > 0)[c.x].astype(np.int64)))
                out = {"doc_id": pa.array(c.ids, pa.int64()), "held_out": pa.array(c.helds, pa.bool_()), "n_tokens": pa.array(c.lengths.astype(np.int64)), "n_known": pa.array(seen), "train_tokens": pa.array(np.full(len(c.ids), total, np.int64)), "base_score": pa.array(base), "score": pa.array(base + gain)}
                yield pa.record_batch(list(out.values()), names=list(out))

    # written here, where the size of Arrow batches is bounded
    return materialise(_held(texts, known).mapInArrow(score, "doc_id bigint, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double"), "scores")
