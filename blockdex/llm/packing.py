"""Best-fit packing with certified bounds.

Pieces are packed by best-fit decreasing within partitions of bounded size.
Dual feasible functions give each partition a lower bound on its number of bins;
a partition that meets its bound keeps all bins but those with much room.  The others keep their full bins.
The documents of all other bins are pooled, dealt anew to partitions and packed again, for as
long as that saves bins and the bound of all pieces together is not met.
"""

from __future__ import annotations

import zlib
from array import array
from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, text_or_empty

CAPACITY = 2048
#: Pieces one task packs at a time.
GROUP_PIECES = 40_000
#: A bin of a certified partition with more than this share of room is pooled too.
MUCH_ROOM = 0.02


#: Fixed value: the pre-token pattern of the vocabulary's byte-level scheme.
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def _byte_of() -> dict[str, int]:
    """The printable stand-in of each byte in vocabulary files, inverted."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


class Encoder:
    """Ids of a byte-level BPE vocabulary file, as ``tokenizers`` gives them.

    The merge order of such a file is the order of its ids, so a rank table read from
    it gives the same ids (tested against the library) several times faster.  Texts with special
    tokens' own strings go to the library."""

    def __init__(self, path: str):
        import tiktoken
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.specials = [t.content for t in self.whole.get_added_tokens_decoder().values()]
        byte_of = _byte_of()
        ranks = {bytes(byte_of[c] for c in t): i for t, i in self.whole.get_vocab(with_added_tokens=False).items() if t not in self.specials}
        bpe = tiktoken.Encoding("from_file", pat_str=PRE_TOKEN, mergeable_ranks=ranks, special_tokens={})
        self.bpe = lambda text: array("I", bpe.encode_ordinary(text)).tobytes()

    def encode(self, text: str) -> bytes:
        """32-bit ids of ``text``, in one string of native (little-endian) byte order."""
        if any(s in text for s in self.specials):
            return np.asarray(self.whole.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        return self.bpe(text)


@cache
def encoder_of(path: str) -> Encoder:
    """One encoder a worker process."""
    return Encoder(path)


def default_vocabulary() -> str:
    from blockdex import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None, capacity: int = CAPACITY, end_id: int = 0, keep_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]) of every row.

    A document is its ids and then ``end_id``.  One longer than ``capacity`` is cut
    into pieces of exactly that length, but the first, which takes the remainder.
    Null text counts as empty: one piece of the end id alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(vocabulary or default_vocabulary())
        end = np.asarray([end_id], "<u4").tobytes()
        for b in batches:
            out: list[tuple] = []
            for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                ids = encoder.encode(text) + end
                n = len(ids) // 4
                at, k = 0, 0
                size = n % capacity or min(n, capacity)
                while at < n:
                    own = ids[4 * at : 4 * (at + size)]
                    out.append((doc, k, at, size, zlib.crc32(own), own if keep_ids else None))
                    at, k, size = at + size, k + 1, capacity
                if len(out) > 20_000:
                    yield batch(out)
                    out = []
            yield batch(out)

    def batch(rows: list[tuple]) -> pa.RecordBatch:
        cols = list(zip(*rows, strict=True)) or [()] * 6
        kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
        names = ["doc_id", "piece", "start", "length", "ids_crc32", "ids"]
        return pa.record_batch([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)][: 5 + keep_ids], names=names[: 5 + keep_ids])

    schema = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids binary" * keep_ids
    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), text_or_empty(text_col).alias("t")).mapInArrow(run, schema)


def best_fit_decreasing(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bin, offset) of each item and the fill of each bin.  Ties by input order.

    Open bins are kept by room left; a bit set of the rooms in use finds the least
    room that fits in a few machine operations."""
    order = np.argsort(-lengths, kind="stable")
    bins, offsets = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    by_room: list[list[int]] = [[] for _ in range(capacity + 1)]
    rooms, fills = 0, []
    for i in order.tolist():
        n = int(lengths[i])
        fit = rooms >> n
        if fit:
            room = n + (fit & -fit).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                rooms &= ~(1 << room)
        else:
            b, room = len(fills), capacity
            fills.append(0)
        bins[i], offsets[i] = b, fills[b]
        fills[b] += n
        room -= n
        if room:
            by_room[room].append(b)
            rooms |= 1 << room
    return bins, offsets, np.asarray(fills, np.int64)


def lower_bound(histogram: np.ndarray, capacity: int = CAPACITY) -> int:
    """Bins that any packing of these lengths needs at least.

    histogram[l] counts items of length l, 0 <= l <= capacity.  Two families of dual
    feasible functions are tried for every threshold: the one that rounds lengths above
    capacity - t up to a whole bin and drops those below t, and the one that counts
    how many (k+1)-ths of a bin a length passes."""
    n = np.arange(capacity + 1)
    best = -(-int((histogram * n).sum()) // capacity)
    for t in range(1, capacity // 2 + 1):
        whole = histogram[capacity - t + 1 :].sum()
        best = max(best, int(whole) + -(-int((histogram[t : capacity - t + 1] * n[t : capacity - t + 1]).sum()) // capacity))
    for k in range(1, 101):
        scaled = (k + 1) * n
        value = np.where(scaled % capacity == 0, scaled * k, (scaled // capacity) * capacity * (k + 1))  # times capacity * k * (k + 1)
        best = max(best, -(-int((histogram * value).sum()) // (capacity * k * (k + 1))))
    return best


PACKED = "key bigint, length bigint, sequence_id bigint, offset bigint, certified boolean, fill bigint"


def _pack_group(capacity: int, base: int):
    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("key", kind="stable")
        lengths = rows["length"].to_numpy(np.int64)
        bins, offsets, fills = best_fit_decreasing(lengths, capacity)
        sure = len(fills) == lower_bound(np.bincount(lengths, minlength=capacity + 1), capacity)
        return pd.DataFrame({"key": rows["key"], "length": lengths, "sequence_id": base + (int(key[0]) << 24) + bins, "offset": offsets, "certified": sure, "fill": fills[bins]})

    return run


def _histogram(items: DataFrame, capacity: int) -> np.ndarray:
    out = np.zeros(capacity + 1, np.int64)
    for r in items.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect():
        out[r["length"]] = r["n"]
    return out


def pack(items: DataFrame, capacity: int = CAPACITY, group_pieces: int = GROUP_PIECES) -> DataFrame:
    """(key, length, sequence_id, offset, certified) for items (key BIGINT unique, length 1..capacity).

    ``certified`` tells whether the partition that packed the item last met its lower bound.  Rounds go on
    while they save bins: one that saves none is not taken, and the one before it stands.  An empty table gives an
    empty result."""
    todo = materialise(items.select("key", "length"), "topack")
    bound = lower_bound(_histogram(todo, capacity), capacity)
    done = before = None
    kept = best = r = 0
    while True:
        n = todo.count()
        if not n:
            break
        groups = max(1, -(-n // group_pieces))
        dealt = todo.withColumn("g", F.pmod(F.xxhash64("key", F.lit(r)), F.lit(groups)))
        packed = materialise(dealt.groupBy("g").applyInPandas(_pack_group(capacity, r << 56), PACKED), "packed")
        bins = packed.agg(F.count_if(F.col("offset") == 0)).first()[0]
        if before is not None and kept + bins >= best:
            done = before if done is None else done.unionByName(before)
            break
        best = kept + bins
        room = (F.col("fill") < capacity) & (~F.col("certified") | (F.col("fill") < int(capacity * (1 - MUCH_ROOM))))
        own = packed.filter(~room)
        if best <= bound or groups == 1:
            done = packed if done is None else done.unionByName(packed)
            break
        done = own if done is None else done.unionByName(own)
        kept += own.agg(F.count_if(F.col("offset") == 0)).first()[0]
        before = packed.filter(room)
        todo, r = before.select("key", "length"), r + 1
    if done is None:
        return items.sparkSession.createDataFrame([], "key bigint, length bigint, sequence_id bigint, offset bigint, certified boolean")
    return done.select("key", "length", "sequence_id", "offset", "certified")


def pack_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None, capacity: int = CAPACITY, group_pieces: int = GROUP_PIECES) -> DataFrame:
    """Every piece of every row with its place: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    Rows with the same doc_id are packed each for itself.  Null and empty texts are
    one piece of one id; an empty table gives an empty result."""
    cut = pieces(docs, id_col, text_col, vocabulary, capacity)
    cut = materialise(cut.withColumn("key", F.monotonically_increasing_id()), "pieces")
    placed = materialise(pack(cut.select("key", "length"), capacity, group_pieces), "placed")
    return cut.join(placed.select("key", "sequence_id", "offset"), "key").drop("key")
