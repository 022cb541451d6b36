"""WARC archives with revisit records and a two-level capture index.

Records are written by Spark's text writer with the record separator as line
separator, so the files are plain, uncompressed WARC/1.1 on whatever store Spark
writes to.  The capture index has one line a record under a sort-friendly URL key,
in gzip blocks; a sparse directory holds each block's first key.  A lookup
binary-searches the directory, then the block, then reads the record's byte range.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import json
import uuid
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from urllib.parse import urlsplit

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, scratch_path, text_or_empty

SEPARATOR = "\r\n\r\n"
#: Bounds of one archive file, which a reader takes in whole: bytes on average, bytes if all its pages were the longest.
FILE_BYTES, FILE_BYTES_AT_WORST = 64 << 20, 256 << 20
BLOCK_LINES = 3000
#: Blocks whose keys the driver searches by itself; a larger directory stays a table.
DRIVER_BLOCKS = 100_000
#: Bytes of an archive whose records one task reads in order.
STRETCH = 4 << 20
DATE = "2024-01-01T00:00:00Z"


def payload_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def url_key(url: str | None) -> str:
    """Reversed-host key: scheme, user and fragment dropped, host labels reversed, lower case host.

    Null and hopeless URLs give keys that begin with ``)``."""
    try:
        s = urlsplit(url or "")
        host, port = (s.hostname or "").lower(), s.port
    except ValueError:
        return ")" + (url or "")
    host = host.removeprefix("www.")
    key = ",".join(reversed(host.split("."))) + (f":{port}" if port and port not in (80, 443) else "") + ")"
    return key + (s.path or "/") + (f"?{s.query}" if s.query else "")


def target_uri(url: str | None) -> str:
    """A URL as records and the capture index hold it."""
    return "".join(c if c.isprintable() else f"%{ord(c):02X}" for c in url or "")


def record(kind: str, page_id: int | None, url: str, digest: str, payload: bytes, size: int, refers_to: int | None) -> str:
    """One WARC record without its closing separator; revisits carry no payload.

    Page ids ride in own header fields, so that nothing but the archive is needed to read back."""
    body = payload.decode() if kind == "response" else ""
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {target_uri(url)}", f"WARC-Payload-Digest: sha1:{digest}", f"X-Page-Id: {'-' if page_id is None else page_id}", f"X-Payload-Length: {size}"]
    if kind == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{refers_to}')}>", f"X-Refers-To-Page: {refers_to}"]
    head += ["Content-Type: text/html", f"Content-Length: {len(payload) if kind == 'response' else 0}"]
    return "\r\n".join(head) + SEPARATOR + body


def parse(data: bytes) -> Iterator[tuple[int, int, dict[str, str], bytes]]:
    """(offset, length, headers, payload) of each record of a file."""
    at, n = 0, len(data)
    while at < n:
        end = data.index(b"\r\n\r\n", at)
        head = dict(x.split(": ", 1) for x in data[at:end].decode().split("\r\n")[1:])
        body = end + 4
        stop = body + int(head["Content-Length"])
        yield at, stop + 4 - at, head, data[body:stop]
        at = stop + 4


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", min_revisit_bytes: int = 0) -> None:
    """Write one record a row.  Of equal payloads of ``min_revisit_bytes`` or more, the one
    with the smallest id is a response and the others are revisits of it; smaller payloads
    are all responses.  Null html is an empty payload, a null url an empty one.  Rows that repeat an id are written
    each; of rows that repeat the response's id and payload all are responses.  A null id is written as such and
    is nobody's response unless a payload has no other id.  Other columns are ignored; an empty table gives no record."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [t.as_buffer().to_pybytes() for t in b.column(1).cast(pa.large_binary())]
            yield pa.record_batch([b.column(0), pa.array([payload_digest(x) for x in got]), pa.array([len(x) for x in got], pa.int64())], names=["page_id", "digest", "bytes"])

    src = pages.select(F.col(id_col).cast("bigint").alias("page_id"), text_or_empty(url_col).alias("url"), text_or_empty(html_col).alias("html"))
    keys = materialise(src.select("page_id", "html").mapInArrow(digest, "page_id bigint, digest string, bytes bigint"), "digests")
    mean, most = keys.agg(F.avg("bytes"), F.max("bytes")).first()
    a_file = max(1, min(FILE_BYTES // (int(mean or 0) + 600), FILE_BYTES_AT_WORST // (int(most or 0) + 600)))
    firsts = keys.filter(F.col("bytes") >= min_revisit_bytes).groupBy("digest").agg(F.min("page_id").alias("first_id"), F.count(F.lit(1)).alias("n")).filter("n > 1").select("digest", "first_id")
    firsts = materialise(firsts, "firsts")

    def with_digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [payload_digest(t.as_buffer().to_pybytes()) for t in b.column(2).cast(pa.large_binary())]
            yield pa.record_batch([*b.columns, pa.array(got)], names=["page_id", "url", "html", "digest"])

    rows = src.mapInArrow(with_digest, "page_id bigint, url string, html string, digest string").join(firsts, "digest", "left")

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for r in b.to_pylist():
                body = r["html"].encode()
                again = r["first_id"] is not None and r["first_id"] != r["page_id"] and len(body) >= min_revisit_bytes
                out.append(record("revisit" if again else "response", r["page_id"], r["url"], r["digest"], body, len(body), r["first_id"]))
            yield pa.record_batch([pa.array(out, pa.string())], names=["value"])

    lines = rows.select("page_id", "url", "html", "digest", "first_id").mapInArrow(build, "value string")
    lines.write.option("lineSep", SEPARATOR).option("maxRecordsPerFile", a_file).text(path)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """(file, offset, length, page_id, url, record_type, payload_bytes, payload_digest, refers_to, intact) of every record.

    intact: a response's payload has the digest and length its header states."""
    kinds = "file string, offset bigint, length bigint, page_id bigint, url string, record_type string, payload_bytes bigint, payload_digest string, refers_to bigint, intact boolean"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in kinds.split(", ")]
        types = [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.bool_()]
        for b in batches:
            for file, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                rows = []
                for at, size, h, body in parse(data):
                    stated, said = int(h["X-Payload-Length"]), h["WARC-Payload-Digest"].removeprefix("sha1:")
                    whole = h["WARC-Type"] == "revisit" or (payload_digest(body) == said and len(body) == stated)
                    rows.append((file, at, size, None if h["X-Page-Id"] == "-" else int(h["X-Page-Id"]), h["WARC-Target-URI"], h["WARC-Type"], stated, said, int(h["X-Refers-To-Page"]) if "X-Refers-To-Page" in h else None, whole))
                cols = list(zip(*rows, strict=True)) or [()] * len(names)
                yield pa.record_batch([pa.array(c, k) for c, k in zip(cols, types, strict=True)], names=names)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path)
    return files.select("path", "content").mapInArrow(run, kinds)


def build_index(records: DataFrame, path: str, block_lines: int = BLOCK_LINES) -> None:
    """Write the capture index of ``read_archives`` rows: blocks of lines and the directory of their first and last keys, sorted by key.

    Keys are sorted by a range exchange; each task writes its lines in gzip blocks, which are numbered."""

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.record_batch([pa.array([url_key(u) for u in b.column(0).to_pylist()], pa.string()), *b.columns[1:]], names=["key", "page_id", "file", "offset", "length"])

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        kept: list[tuple[str, str]] = []
        number = TaskContext.get().partitionId() << 33
        for b in batches:
            for r in b.to_pylist():
                kept.append((r["key"], json.dumps([r["key"], r["page_id"], r["file"], r["offset"], r["length"]], ensure_ascii=False)))
                if len(kept) >= block_lines:
                    yield block(number, kept)
                    kept, number = [], number + 1
        if kept:
            yield block(number, kept)

    def block(number: int, kept: list[tuple[str, str]]) -> pa.RecordBatch:
        data = gzip.compress("\n".join(x for _, x in kept).encode(), mtime=0)
        return pa.record_batch([pa.array([number], pa.int64()), pa.array([kept[0][0]]), pa.array([kept[-1][0]]), pa.array([len(kept)], pa.int32()), pa.array([data], pa.binary())], names=["block", "first_key", "last_key", "lines", "data"])

    keys = records.select("url", "page_id", "file", "offset", "length").mapInArrow(keyed, "key string, page_id bigint, file string, offset bigint, length bigint")
    # the page id breaks ties, so a key held by a third of all rows is spread over ranges too
    spread = keys.repartitionByRange("key", "page_id", "file", "offset").sortWithinPartitions("key", "page_id", "file", "offset")
    spread.mapInArrow(blocks, _BLOCK).write.parquet(path)


_BLOCK = "block bigint, first_key string, last_key string, lines int, data binary"


def index_lines(spark: SparkSession, path: str) -> DataFrame:
    """(key, page_id, file, offset, length) of every line of a capture index, block by block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for first, last, n, data in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                rows = [json.loads(x) for x in gzip.decompress(data).decode().split("\n")]
                if len(rows) != n or rows[0][0] != first or rows[-1][0] != last:
                    raise ValueError("a block of the capture index does not hold what its directory says")
                key, page, file, offset, length = zip(*rows)
                yield pa.record_batch([pa.array(key, pa.string()), pa.array(page, pa.int64()), pa.array(file, pa.string()), pa.array(offset, pa.int64()), pa.array(length, pa.int64())], names=["key", "page_id", "file", "offset", "length"])

    return spark.read.schema(_BLOCK).parquet(path).select("first_key", "last_key", "lines", "data").mapInArrow(run, "key string, page_id bigint, file string, offset bigint, length bigint")


def through_index(records: DataFrame, path: str) -> DataFrame:
    """Rows of ``read_archives`` as the capture index at ``path`` leads to them.

    Every line must name the place, length and page of one record, and every record must have one line;
    anything else is an error, so an index that loses or repeats entries does not go unnoticed."""
    lines = index_lines(records.sparkSession, path).select(F.col("file").alias("_file"), F.col("offset").alias("_offset"), F.col("length").alias("_length"), F.col("page_id").alias("_page"))
    both = lines.join(records, (F.col("_file") == F.col("file")) & (F.col("_offset") == F.col("offset")), "full_outer")
    right = F.col("_page").eqNullSafe(F.col("page_id")) & F.col("_length").eqNullSafe(F.col("length")) & F.col("file").isNotNull()
    broken = F.raise_error(F.concat(F.lit("the capture index and the archives differ at "), F.coalesce("file", "_file", F.lit("?")), F.lit(":"), F.coalesce("offset", "_offset").cast("string")))
    counted = both.withColumn("record_type", F.when(right, F.col("record_type")).otherwise(broken))
    return counted.select(F.col("_page").alias("page_id"), *[c for c in records.columns if c != "page_id"])


def captures_of(pages: DataFrame, path: str, url_col: str = "url") -> DataFrame:
    """(page_id, file, offset, length) of every capture of the URLs of ``pages``, by the index at ``path``.

    Tasks search the directory for each distinct key, blocks go to the keys that it sends to them, and each block is searched
    for its keys.  Of a directory of more than DRIVER_BLOCKS rows tasks hold rows chosen by hash, which give a
    section; the section's blocks are then compared with the key in a join."""
    index = pages.sparkSession.read.schema(_BLOCK).parquet(path)
    # blocks are numbered in the order of their keys
    n = index.count()
    stride = -(-n // DRIVER_BLOCKS) or 1
    bounds = index.select("block", "first_key", "last_key")
    rows = sorted(bounds.filter(F.pmod(F.xxhash64("block"), F.lit(stride)) == 0).collect()) if n else []
    number, first, last = ([r[k] for r in rows] for k in range(3))

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.record_batch([pa.array([url_key(target_uri(u)) for u in b.column(0).to_pylist()], pa.string())], names=["key"])

    def named(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keys = b.column(0).to_pylist()
            if stride == 1:
                found = [(k, x, None) for k in keys for x in number[bisect_left(last, k) : bisect_right(first, k)]]
            else:
                # blocks from the last row wholly before the key up to the first row wholly after it
                spans = [(k, bisect_left(last, k) - 1, bisect_right(first, k)) for k in keys]
                found = [(k, number[i] if i >= 0 else -1, number[j] if j < len(number) else 1 << 62) for k, i, j in spans]
            yield pa.record_batch([pa.array([x[c] for x in found], t) for c, t in enumerate((pa.string(), pa.int64(), pa.int64()))], names=["key", "block", "until"])

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for data, wanted in zip(b.column(0), b.column(1).to_pylist(), strict=True):
                lines = [json.loads(x) for x in gzip.decompress(data.as_py()).decode().split("\n")]
                keys = [x[0] for x in lines]
                out = [x for k in wanted for x in lines[bisect_left(keys, k) : bisect_right(keys, k)]]
                yield pa.record_batch([pa.array([x[1] for x in out], pa.int64()), pa.array([x[2] for x in out], pa.string()), pa.array([x[3] for x in out], pa.int64()), pa.array([x[4] for x in out], pa.int64())], names=["page_id", "file", "offset", "length"])

    keys = materialise(pages.select(text_or_empty(url_col).alias("url")).mapInArrow(keyed, "key string").distinct(), "keys")
    sent = keys.mapInArrow(named, "key string, block bigint, until bigint")
    if stride > 1:
        between = (F.col("number") >= F.col("block")) & (F.col("number") <= F.col("until")) & (F.col("first_key") <= F.col("key")) & (F.col("last_key") >= F.col("key"))
        sent = sent.join(bounds.withColumnRenamed("block", "number"), between).select("key", F.col("number").alias("block"))
    asked = materialise(sent.groupBy("block").agg(F.collect_list("key").alias("wanted")), "asked")
    return index.select("block", "data").join(asked, "block").select("data", "wanted").mapInArrow(search, "page_id bigint, file string, offset bigint, length bigint")


def _open(file: str):
    """A file of the shared folder as executors' Python reaches it: by local path, or through Arrow's file systems."""
    if file.startswith("/") or file.startswith("file:"):
        return open("/" + file.removeprefix("file:").lstrip("/"), "rb")  # noqa: SIM115
    from pyarrow import fs

    store, at = fs.FileSystem.from_uri(file)
    return store.open_input_file(at)


def read_captures(captures: DataFrame) -> DataFrame:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to) of the record at each place that ``captures`` names.

    Only the byte ranges are read.  A range that holds anything but one whole record of the page, a payload
    that differs from its digest, and a place that comes twice are errors."""
    kinds = [("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, source, before = None, None, None
        for b in batches:
            out = []
            for page, file, offset, length in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if file != now:
                    if source is not None:
                        source.close()
                    now, source = file, _open(file)
                if (file, offset) == before:
                    raise ValueError(f"the capture index names {file}:{offset} twice")
                before = file, offset
                source.seek(offset)
                data = source.read(length)
                _, size, h, body = next(parse(data)) if data.startswith(b"WARC/") else (0, -1, {}, b"")
                own = None if h.get("X-Page-Id") == "-" else int(h.get("X-Page-Id", -1))
                if size != length or len(data) != length or own != page:
                    raise ValueError(f"the capture index and the archives differ at {file}:{offset}")
                stated, said = int(h["X-Payload-Length"]), h["WARC-Payload-Digest"].removeprefix("sha1:")
                if h["WARC-Type"] != "revisit" and (payload_digest(body) != said or len(body) != stated):
                    raise ValueError(f"record differs from its digest: page {page}")
                out.append((page, stated, said, h["WARC-Type"], int(h["X-Refers-To-Page"]) if "X-Refers-To-Page" in h else None))
            yield pa.record_batch([pa.array([x[k] for x in out], t) for k, (_, t) in enumerate(kinds)], names=[n for n, _ in kinds])
        if source is not None:
            source.close()

    rows = captures.select("page_id", "file", "offset", "length")
    dealt = rows.repartition("file", F.floor(F.col("offset") / STRETCH)).sortWithinPartitions("file", "offset")
    return dealt.mapInArrow(run, "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint")


class CaptureIndex:
    """Lookups by URL through directory, block and byte range."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.blocks = spark, spark.read.schema(_BLOCK).parquet(path)
        # one short row a block of thousands of lines; a directory of more rows stays where it is
        rows = self.blocks.select("first_key", "last_key", "block").limit(DRIVER_BLOCKS + 1).collect()
        rows = sorted(rows) if len(rows) <= DRIVER_BLOCKS else None
        self.first, self.last, self.number = ([r[k] for r in rows] for k in range(3)) if rows is not None else (None, None, None)

    def _named(self, key: str) -> list[int] | None:
        """Blocks that the directory names for a key, by binary search."""
        if self.first is None:
            return [r[0] for r in self.blocks.filter((F.col("first_key") <= key) & (F.col("last_key") >= key)).select("block").collect()]
        return self.number[bisect_left(self.last, key) : bisect_right(self.first, key)]

    def captures(self, url: str) -> list[tuple[int, str, int, int]]:
        """(page_id, file, offset, length) of every capture of ``url``."""
        key = url_key(target_uri(url))
        named = self._named(key)
        if not named:
            return []
        out = []
        for r in self.blocks.filter(F.col("block").isin(named)).select("data").collect():
            lines = [json.loads(x) for x in gzip.decompress(r["data"]).decode().split("\n")]
            keys = [x[0] for x in lines]
            out += [tuple(x[1:]) for x in lines[bisect_left(keys, key) : bisect_right(keys, key)]]
        return sorted(out, key=lambda c: (c[0] is None, c[0] or 0, *c[1:]))

    def fetch(self, capture: tuple[int, str, int, int]) -> tuple[dict[str, str], bytes]:
        """Headers and payload of one capture, by a range read through Spark's file system layer."""
        _, file, offset, length = capture
        jvm = self.spark._jvm
        at = jvm.org.apache.hadoop.fs.Path(file)
        stream = at.getFileSystem(self.spark._jsc.hadoopConfiguration()).open(at)
        try:
            stream.seek(offset)
            data = bytes(jvm.org.apache.commons.io.IOUtils.toByteArray(jvm.org.apache.commons.io.input.BoundedInputStream(stream, length)))
        finally:
            stream.close()
        return next((h, body) for _, _, h, body in parse(data))


def archive(pages: DataFrame, min_revisit_bytes: int = 0) -> tuple[DataFrame, str]:
    """Write archives in the shared folder and read them back: (records, path)."""
    path = scratch_path(pages.sparkSession, "warc")
    write_archives(pages, path, min_revisit_bytes=min_revisit_bytes)
    return read_archives(pages.sparkSession, path), path
