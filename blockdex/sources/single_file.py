"""An index as one file: the blocks' segments in order, and their places at its end.

The many-file folder is the form for large indexes; one file is written by one stream, so
its size has a limit, checked before anything is read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.build import SEGMENT, BlockIndex, decode

STREAMS = ("docs", "freqs", "gaps", "ranks")
#: One entry of the closing array: 64-bit little-endian integers.  sizes are the bytes of the streams and the codebook.
NUMBERS = ("block_group", "block_id", "run_id", "doc_lo", "doc_hi", "n_docs", "n_postings", "doc_bits", "freq_bits", "gap_bits", "rank_bits")
ENTRY = np.dtype([("start", "<i8"), *((n, "<i8") for n in NUMBERS), *((f"size_{s}", "<i8") for s in (*STREAMS, "codebook"))])


def _columns() -> list[str]:
    return [c.split()[0] for c in SEGMENT.split(", ")]


def export_single_file(index: BlockIndex, path: str, limit: int = 1 << 30) -> int:
    """Write the stored segments of ``index`` to the new file ``path``; returns its bytes.

    Segments go in order of block and run, one at a time, through the file system of the path.
    Raises ValueError if they have more than ``limit`` bytes: such an index stays a folder,
    whose manifest says where each block is.  An index without segments gives a file without entries."""
    spark = index.spark
    size = sum((F.length(s) for s in STREAMS), F.size("codebook") * 8)
    total = index.segments.agg(F.coalesce(F.sum(size.cast("bigint")), F.lit(0))).first()[0]
    if total > limit:
        raise ValueError(f"{total} bytes of segments are more than {limit}; keep the folder and its manifest")
    jvm = spark._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    out = at.getFileSystem(spark._jsc.hadoopConfiguration()).create(at, False)
    entries, start = [], 0
    try:
        for r in index.segments.select(*_columns()).orderBy("block_id", "run_id").toLocalIterator():
            parts = [bytes(r[s]) for s in STREAMS] + [np.asarray(r["codebook"], "<i8").tobytes()]
            entries.append((start, *(r[n] for n in NUMBERS), *map(len, parts)))
            blob = b"".join(parts)
            out.write(bytearray(blob))
            start += len(blob)
        tail = np.array(entries, ENTRY).tobytes() + np.array([len(entries)], "<i8").tobytes()
        out.write(bytearray(tail))
    finally:
        out.close()
    return start + len(tail)


def parse_segments(data: bytes) -> list[dict]:
    """The segment rows of one exported file."""
    n = int(np.frombuffer(data[-8:], "<i8")[0])
    rows = []
    for e in np.frombuffer(data[len(data) - 8 - n * ENTRY.itemsize : len(data) - 8], ENTRY):
        row, at = {k: int(e[k]) for k in NUMBERS}, int(e["start"])
        for s in (*STREAMS, "codebook"):
            end = at + int(e[f"size_{s}"])
            row[s] = data[at:end]
            at = end
        rows.append(row | {"codebook": np.frombuffer(row["codebook"], "<i8").tolist()})
    return rows


def read_single_file(spark: SparkSession, path: str) -> DataFrame:
    """Segments of exported files (a file, a folder or a pattern), one task a file."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for data in b["content"]:
                yield pd.DataFrame(parse_segments(bytes(data)), columns=_columns())

    return spark.read.format("binaryFile").load(path).select("content").mapInPandas(run, SEGMENT)


def postings_of_file(spark: SparkSession, path: str) -> DataFrame:
    """Postings (block_id, run_id, doc_id, pos, word_id) of exported files."""
    return decode(read_single_file(spark, path))
