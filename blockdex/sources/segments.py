"""One segment as a string of bytes that tells its own length, and strings of them back to segments."""

from __future__ import annotations

import numpy as np

STREAMS = ("docs", "freqs", "gaps", "ranks")
NUMBERS = ("block_group", "block_id", "run_id", "doc_lo", "doc_hi", "n_docs", "n_postings", "doc_bits", "freq_bits", "gap_bits", "rank_bits")
HEAD = np.dtype([*((n, "<i8") for n in NUMBERS), *((f"size_{s}", "<i8") for s in (*STREAMS, "codebook"))])


def pack_segment(row: dict) -> bytes:
    parts = [bytes(row[s]) for s in STREAMS] + [np.asarray(row["codebook"], "<i8").tobytes()]
    return np.array([(*(row[n] for n in NUMBERS), *map(len, parts))], HEAD).tobytes() + b"".join(parts)


def unpack_segments(data: bytes) -> list[dict]:
    rows, at = [], 0
    while at < len(data):
        e = np.frombuffer(data, HEAD, 1, at)[0]
        row, at = {k: int(e[k]) for k in NUMBERS}, at + HEAD.itemsize
        for s in (*STREAMS, "codebook"):
            end = at + int(e[f"size_{s}"])
            row[s] = data[at:end]
            at = end
        rows.append(row | {"codebook": np.frombuffer(row["codebook"], "<i8").tolist()})
    return rows
