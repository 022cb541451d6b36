"""A paged store written in place: reserved slots, a location table, and what happens when a slot is full.

Addresses belong to one logical file (or one a block).  A block's bytes grow from the middle of its slot to
both sides in turn, so borders with both neighbours can move while its bytes stay.  The layout - slots and
the pieces in them, a few numbers a block and run - is decided on the driver; bytes are moved by
tasks.  Storage of a cluster knows no writing into a file, so the file is kept as pages (generation,
file, page): a generation holds what one build or update wrote, each page once, and nothing is
rewritten but what is relocated.  ``state`` is written last and makes a generation visible.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..scratch import materialise
from ..sources.segments import pack_segment, unpack_segments
from . import splitters
from .build import COLUMNS, SEGMENT, BuildSpec, code_documents, spread

PAGE = 1 << 16
#: Parts of a build after each of which space is looked at; several runs of tasks make one part.
MOST_PARTS = 64
PIECE = "gen int, file int, address bigint, length bigint, block_id int, part int, piece_offset bigint, slot int"
SLOT = "slot int, start bigint, end bigint, lo bigint, hi bigint, place int"


@dataclass(frozen=True)
class StorePolicy:
    """overflow: ``slack`` (slots as reserved), ``propagate`` (neighbours lend each other space), ``file_per_block``;
    on_failure: what a block does that still lacks space: ``relocate`` (at most ``max_moves`` blocks) or ``split``
    (the rest goes to the slot with most room); reserve: slots over estimates;
    watch_from: share of a build from which expected sizes are taken from written ones."""

    overflow: str = "propagate"
    on_failure: str = "relocate"
    reserve: float = 1.3
    max_moves: int = 5
    watch_from: float = 0.7

    def __post_init__(self):
        if self.overflow not in ("slack", "propagate", "file_per_block") or self.on_failure not in ("relocate", "split"):
            raise ValueError(f"unknown policy {self.overflow!r}, {self.on_failure!r}")


@dataclass
class Layout:
    """Slots [start, end) with written bytes [lo, hi); ``order`` are slots as they lie, ``pieces`` what is in them.

    A piece is (gen, file, address, length, block, part, offset in the part, slot)."""

    start: np.ndarray
    end: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    order: list[int]
    policy: StorePolicy
    gen: int = 0
    pieces: list[list[int]] = field(default_factory=list)
    turn: int = 0
    counts: dict[str, int] = field(default_factory=lambda: dict.fromkeys(("seeks", "short", "borrowed", "relocated", "relocated_bytes", "splits", "appended", "peak"), 0))

    @classmethod
    def reserve(cls, estimate: np.ndarray, policy: StorePolicy) -> Layout:
        """Slots in order of estimated size, each ``reserve`` times its estimate."""
        size = np.maximum(1, np.ceil(np.asarray(estimate, float) * policy.reserve)).astype(np.int64)
        if policy.overflow == "file_per_block":
            size[:] = 0
        order = np.argsort(size, kind="stable")
        end = np.empty_like(size)
        end[order] = np.cumsum(size[order])
        start = end - size
        middle = (start + end) // 2
        return cls(start, end, middle.copy(), middle.copy(), order.tolist(), policy)

    def __post_init__(self):
        self._grown()

    def _grown(self, copies: int = 0) -> None:
        top = int(self.end.max(initial=0)) if self.policy.overflow != "file_per_block" else sum(p[3] for p in self.pieces)
        self.counts["peak"] = max(self.counts["peak"], top + copies)

    def used(self) -> int:
        return sum(p[3] for p in self.pieces)

    def room(self, i: int) -> tuple[int, int]:
        return int(self.lo[i] - self.start[i]), int(self.end[i] - self.hi[i])

    def _put(self, slot: int, length: int, left: bool) -> int:
        if left:
            self.lo[slot] -= length
            return int(self.lo[slot])
        self.hi[slot] += length
        return int(self.hi[slot] - length)

    def write(self, part: int, sizes: np.ndarray, done: float) -> None:
        """Place one part: ``sizes`` bytes a block; ``done`` is the share of all that is written with it."""
        if self.policy.overflow == "propagate" and done >= self.policy.watch_from:
            own = np.zeros(len(self.start))
            for p in self.pieces:
                own[p[7]] += p[3]
            self.propagate((own + sizes) / done)
        self.turn += 1
        for block in np.flatnonzero(sizes):
            self._write_block(int(block), part, int(sizes[block]))
        self._grown()

    def _write_block(self, b: int, part: int, n: int) -> None:
        self.counts["seeks"] += 1
        put = lambda file, at, length, offset, slot: self.pieces.append([self.gen, file, at, length, b, part, offset, slot])
        if self.policy.overflow == "file_per_block":
            put(b + 1, int(self.hi[b]), n, 0, b)
            self.hi[b] += n
            return
        for again in (False, True):
            left, right = self.room(b)
            first = self.turn % 2 == 0
            for side in (first, not first):
                if (left if side else right) >= n:
                    put(0, self._put(b, n, side), n, 0, b)
                    return
            if left + right >= n:
                head = left if first else right
                if head:
                    put(0, self._put(b, head, first), head, 0, b)
                put(0, self._put(b, n - head, not first), n - head, head, b)
                return
            if again:
                break
            self.counts["short"] += 1
            if self.policy.on_failure == "relocate" and self.counts["relocated"] < self.policy.max_moves:
                self.relocate(b, n)
            else:
                break
        # split: the part goes to the slot with most room on one side
        self.counts["splits"] += 1
        rooms = np.maximum(self.lo - self.start, self.end - self.hi)
        host = int(rooms.argmax())
        if rooms[host] >= n:
            put(0, self._put(host, n, int(self.lo[host] - self.start[host]) >= n), n, 0, host)
            return
        self.counts["appended"] += 1
        last = self.order[-1]
        # no slot can host it: the file grows by one slot's end
        gap = int(self.end.max()) - int(self.end[last])
        if gap == 0 and self.hi[last] == self.end[last]:
            self.end[last] += n
            put(0, self._put(last, n, False), n, 0, last)
        else:
            self.relocate(b, n)
            put(0, self._put(b, n, False), n, 0, b)

    def relocate(self, b: int, n: int) -> None:
        """Move a slot's bytes, guests included, to the end of the file, with room to grow; its old place falls to the neighbour before it."""
        own = [p for p in self.pieces if p[7] == b]
        held = sum(p[3] for p in own)
        size = int(np.ceil((held + n) * max(1.1, self.policy.reserve)))
        top = int(self.end.max())
        self.counts["relocated"] += 1
        self.counts["relocated_bytes"] += held
        if b in self.order:
            at = self.order.index(b)
            if at and self.end[self.order[at - 1]] == self.start[b]:
                self.end[self.order[at - 1]] = self.end[b]
            self.order.remove(b)
        self.order.append(b)
        self.start[b], self.end[b] = top, top + size
        self.lo[b] = self.hi[b] = top
        for p in own:
            p[0], p[2] = self.gen, self._put(b, p[3], False)
        self._grown()

    def propagate(self, expected: np.ndarray) -> None:
        """Move borders so that slots hold what blocks are heading for.

        A block that lacks space takes it from the neighbour with more room at the common border; a lender
        left short takes it from its own next neighbour, and so on in the same direction.  A chain that meets written
        bytes or the file's end is undone and the other side tried."""
        need = np.maximum(expected, self.hi - self.lo)
        place = {s: i for i, s in enumerate(self.order)}

        def neighbour(i: int, step: int) -> int | None:
            at = place[i] + step
            if not 0 <= at < len(self.order):
                return None
            j = self.order[at]
            return j if (self.start[j] == self.end[i] if step > 0 else self.end[j] == self.start[i]) else None

        def near_room(j: int | None, step: int) -> int:
            return -1 if j is None else self.room(j)[0 if step > 0 else 1]

        def chain(i: int, step: int) -> bool:
            moves = []
            while (lack := int(np.ceil(need[i])) - int(self.end[i] - self.start[i])) > 0:
                j = neighbour(i, step)
                if near_room(j, step) < lack:
                    for a, b, d in reversed(moves):
                        shift(a, b, -d)
                    return False
                shift(i, j, lack)
                moves.append((i, j, lack))
                i = j
            return True

        def shift(i: int, j: int, d: int) -> None:
            if self.start[j] >= self.end[i]:
                self.end[i] += d
                self.start[j] += d
            else:
                self.start[i] -= d
                self.end[j] -= d

        for i in list(self.order):
            if need[i] > self.end[i] - self.start[i]:
                first = 1 if near_room(neighbour(i, 1), 1) >= near_room(neighbour(i, -1), -1) else -1
                if chain(i, first) or chain(i, -first):
                    self.counts["borrowed"] += 1

    def check(self) -> None:
        """Raises if slots overlap, or written bytes leave their slot or each other."""
        if self.policy.overflow == "file_per_block":
            return
        s = sorted(range(len(self.start)), key=lambda i: (self.start[i], self.end[i]))
        if any(self.end[a] > self.start[b] for a, b in zip(s, s[1:])) or (self.lo < self.start).any() or (self.hi > self.end).any():
            raise AssertionError("slots overlap")
        p = sorted(x[2:4] for x in self.pieces)
        if any(a[0] + a[1] > b[0] for a, b in zip(p, p[1:])):
            raise AssertionError("pieces overlap")


# ---- bytes ---------------------------------------------------------------------


def _with_parts(segments: DataFrame, first_part: int, most_parts: int) -> tuple[DataFrame, np.ndarray]:
    """Packed segments (block_id, part, at, data) and the bytes of each (part, block).

    Runs in order are dealt to parts; the driver sees one row a run and one a part and block."""
    ids = [r[0] for r in segments.select("run_id").distinct().orderBy("run_id").collect()]
    parts = max(1, min(most_parts, len(ids)))
    part_of = segments.sparkSession.createDataFrame([(r, k * parts // len(ids)) for k, r in enumerate(ids)], "run_id bigint, part int")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = b.to_pylist()
            yield pa.record_batch([pa.array([r["run_id"] for r in rows], pa.int64()), pa.array([r["block_id"] for r in rows], pa.int32()), pa.array([pack_segment(r) for r in rows], pa.binary())], names=["run_id", "block_id", "data"])

    packed = materialise(segments.select(*COLUMNS).mapInArrow(pack, "run_id bigint, block_id int, data binary").join(part_of, "run_id"), "packed")
    order = Window.partitionBy("part", "block_id").orderBy("run_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    places = packed.select("run_id", "block_id", "part", F.length("data").cast("bigint").alias("n")).withColumn("at", F.sum("n").over(order) - F.col("n"))
    rows = packed.join(places.select("run_id", "block_id", "at"), ["run_id", "block_id"]).select("block_id", (F.col("part") + first_part).alias("part"), "at", "data")
    k = 0 if not ids else 1 + segments.agg(F.max("block_id")).first()[0]
    sizes = np.zeros((parts if ids else 0, k), np.int64)
    for r in places.groupBy("part", "block_id").agg(F.sum("n").alias("n")).collect():
        sizes[r["part"], r["block_id"]] = r["n"]
    return rows, sizes


def _write_pages(chunks: DataFrame, pieces: DataFrame, path: str, gen: int) -> None:
    """Pages of generation ``gen`` from chunk bytes (block_id, part, at, data) and the pieces placed in it."""
    j = chunks.join(pieces.filter(F.col("gen") == gen), ["block_id", "part"])
    # the stretch of the chunk's bytes that falls into this piece
    a, b = F.greatest("at", "piece_offset"), F.least(F.col("at") + F.length("data"), F.col("piece_offset") + F.col("length"))
    j = j.select("file", (F.col("address") + a - F.col("piece_offset")).alias("to"), F.substring("data", (a - F.col("at") + 1).cast("int"), (b - a).cast("int")).alias("bytes")).filter(F.length("bytes") > 0)
    pages = j.select("file", "to", "bytes", F.explode(F.sequence(F.floor(F.col("to") / PAGE), F.floor((F.col("to") + F.length("bytes") - 1) / PAGE))).alias("page"))
    x = F.greatest(F.col("to"), F.col("page") * PAGE)
    y = F.least(F.col("to") + F.length("bytes"), (F.col("page") + 1) * PAGE)
    cut = pages.select("file", "page", (x - F.col("page") * PAGE).cast("int").alias("at"), F.substring("bytes", (x - F.col("to") + 1).cast("int"), (y - x).cast("int")).alias("bytes"))

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, data = None, bytearray()
        for b in batches:
            out = []
            for file, page, at, part in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                if (file, page) != key:
                    if key:
                        out.append((*key, bytes(data)))
                    key, data = (file, page), bytearray()
                data.extend(bytes(max(0, at - len(data))))
                data[at : at + len(part)] = part
            if out:
                yield page_rows(out)
        if key:
            yield page_rows([(*key, bytes(data))])

    def page_rows(rows: list[tuple]) -> pa.RecordBatch:
        f, p, d = zip(*rows)
        return pa.record_batch([pa.array(f, pa.int32()), pa.array(p, pa.int64()), pa.array(d, pa.binary())], names=["file", "page", "data"])

    dealt = cut.repartition("file", "page").sortWithinPartitions("file", "page", "at")
    dealt.mapInArrow(fill, "file int, page bigint, data binary").write.mode("overwrite").parquet(f"{path}/pages/gen={gen}")


def _read_chunks(spark: SparkSession, path: str, pieces: DataFrame) -> DataFrame:
    """(block_id, part, offset, bytes) of pieces, from the pages they lie on."""
    pages = spark.read.schema("file int, page bigint, data binary, gen int").parquet(f"{path}/pages")
    p = pieces.select("gen", "file", "address", "length", "block_id", "part", "piece_offset", F.explode(F.sequence(F.floor(F.col("address") / PAGE), F.floor((F.col("address") + F.col("length") - 1) / PAGE))).alias("page"))
    x, y = F.greatest(F.col("address"), F.col("page") * PAGE), F.least(F.col("address") + F.col("length"), (F.col("page") + 1) * PAGE)
    cut = F.substring("data", (x - F.col("page") * PAGE + 1).cast("int"), (y - x).cast("int"))
    return p.join(pages, ["gen", "file", "page"]).select("block_id", "part", (F.col("piece_offset") + x - F.col("address")).alias("offset"), cut.alias("bytes"))


class SlotStore:
    """A store in the folder ``path`` as its last state stands.  k slots and the pieces are held by the driver."""

    def __init__(self, spark: SparkSession, path: str, policy: StorePolicy = StorePolicy()):
        self.spark, self.path = spark, path
        self.gen = spark.read.schema("parts int, gen int").parquet(f"{path}/state").agg(F.max("gen")).first()[0]
        row = spark.read.schema("parts int, counts map<string,bigint>, gen int").parquet(f"{path}/state").filter(F.col("gen") == self.gen).first()
        self.parts = row["parts"]
        slots = spark.read.schema(SLOT).parquet(f"{path}/slots/gen={self.gen}").orderBy("slot").collect()
        cols = [np.array([r[c] for r in slots], np.int64) for c in ("start", "end", "lo", "hi")]
        order = [r["slot"] for r in sorted((r for r in slots if r["place"] >= 0), key=lambda r: r["place"])]
        self.pieces = spark.read.schema(PIECE).parquet(f"{path}/pieces/state={self.gen}")
        self.layout = Layout(*cols, order, policy, self.gen, [list(r) for r in self.pieces.collect()], counts=dict(row["counts"]))

    def segments(self, blocks: list[int] | None = None) -> DataFrame:
        """Segments of some blocks, read by their addresses."""
        p = self.pieces if blocks is None else self.pieces.filter(F.col("block_id").isin(blocks or [-1]))

        def parse(key: tuple, t: pa.Table) -> pa.Table:
            rows = sorted(zip(t.column("offset").to_pylist(), t.column("bytes").to_pylist(), strict=True))
            found = unpack_segments(b"".join(x for _, x in rows))
            return pa.Table.from_pylist(found, schema=_SCHEMA)

        return _read_chunks(self.spark, self.path, p).groupBy("block_id", "part").applyInArrow(parse, SEGMENT)

    def append(self, segments: DataFrame) -> SlotStore:
        """Write one more generation; blocks that lack space are relocated or split as the policy says."""
        chunks, sizes = _with_parts(segments, self.parts, 1)
        now = self.layout
        now.gen = self.gen + 1
        before = {(p[4], p[5]): p for p in [list(x) for x in now.pieces]}
        _place(now, sizes, self.parts, 1.0)
        moved = [p for p in now.pieces if p[0] == now.gen and (p[4], p[5]) in before]
        if moved:
            old = self.spark.createDataFrame([(p[4], p[5]) for p in moved], "block_id int, part int").distinct()
            back = _read_chunks(self.spark, self.path, self.pieces.join(old, ["block_id", "part"], "left_semi"))
            chunks = chunks.unionByName(materialise(back, "moved").select("block_id", "part", F.col("offset").alias("at"), F.col("bytes").alias("data")))
        _save(self.spark, self.path, now, chunks, self.parts + len(sizes))
        return SlotStore(self.spark, self.path, now.policy)


_SCHEMA = pa.schema([(c.split()[0], {"int": pa.int32(), "bigint": pa.int64(), "binary": pa.binary(), "array<bigint>": pa.list_(pa.int64())}[c.split()[1]]) for c in SEGMENT.split(", ")])


def _place(layout: Layout, sizes: np.ndarray, first_part: int, whole: float) -> None:
    total, done = sizes.sum() / whole, 0
    k = len(layout.start)
    for i, row in enumerate(sizes):
        done += row.sum()
        layout.write(first_part + i, np.pad(row, (0, k - len(row))), done / max(1, total))
    layout.check()


def _save(spark: SparkSession, path: str, layout: Layout, chunks: DataFrame, parts: int) -> None:
    gen = layout.gen
    at = {s: i for i, s in enumerate(layout.order)}
    slots = [(i, int(layout.start[i]), int(layout.end[i]), int(layout.lo[i]), int(layout.hi[i]), at.get(i, -1)) for i in range(len(layout.start))]
    spark.createDataFrame(slots, SLOT).coalesce(1).write.mode("overwrite").parquet(f"{path}/slots/gen={gen}")
    spark.createDataFrame([tuple(int(x) for x in p) for p in layout.pieces], PIECE).write.mode("overwrite").parquet(f"{path}/pieces/state={gen}")
    _write_pages(chunks, spark.read.schema(PIECE).parquet(f"{path}/pieces/state={gen}"), path, gen)
    state = spark.createDataFrame([(parts, {k: int(v) for k, v in layout.counts.items()})], "parts int, counts map<string,bigint>")
    state.coalesce(1).write.mode("overwrite").parquet(f"{path}/state/gen={gen}")


def estimated_bytes(docs: DataFrame, boundaries: DataFrame, spec: BuildSpec, share: float, k: int) -> np.ndarray:
    """Bytes each block will take, from a share of the documents, scaled by their lengths."""
    some = splitters.sample_documents(docs, share, spec.seed + 1)
    size = lambda df: df.agg(F.coalesce(F.sum(F.length("text")), F.lit(0))).first()[0]
    scale = size(docs) / max(1, size(some))
    coded = code_documents(spread(materialise(some.select("doc_id", "text"), "some")), boundaries, spec)
    streams = sum((F.length(s) for s in ("docs", "freqs", "gaps", "ranks")), F.size("codebook") * 8)
    out = np.zeros(k)
    for r in coded.groupBy("block_id").agg(F.sum(streams).alias("n")).collect():
        out[r["block_id"]] = r["n"] * scale
    return out


def build_store(segments: DataFrame, path: str, estimate: np.ndarray, policy: StorePolicy = StorePolicy(), most_parts: int = MOST_PARTS) -> SlotStore:
    """Write segments, run after run, into slots reserved by ``estimate`` (bytes a block, all blocks of the index)."""
    spark = segments.sparkSession
    chunks, sizes = _with_parts(segments, 0, most_parts)
    layout = Layout.reserve(estimate, policy)
    _place(layout, sizes, 0, 1.0)
    _save(spark, path, layout, chunks, len(sizes))
    return SlotStore(spark, path, policy)


def report(store: SlotStore) -> dict:
    """Measured space and work: blocks short of space, relocations, splits, seeks, and bytes at the worst moment over bytes used."""
    c, used = store.layout.counts, max(1, store.layout.used())
    return {"blocks": len(store.layout.start), "seeks": c["seeks"], "short": c["short"], "short_share": round(c["short"] / max(1, len(store.layout.start)), 6), "borrowed": c["borrowed"], "relocated": c["relocated"], "relocated_share": round(c["relocated_bytes"] / used, 6), "splits": c["splits"], "appended": c["appended"], "peak": c["peak"], "used": used, "peak_ratio": round(c["peak"] / used, 4)}
