"""Code lengths as column expressions, and bit codes in numpy."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def log2_floor(x: Column) -> Column:
    return F.length(F.bin(x.cast("bigint"))) - 1


def gamma_bits(x: Column) -> Column:
    """Bits of the gamma code of x >= 1."""
    return (2 * log2_floor(x) + 1).cast("bigint")


def vbyte_bytes(x: Column) -> Column:
    """Bytes of the variable-byte code of x >= 0: seven bits a byte."""
    return F.floor((F.length(F.bin(x.cast("bigint"))) + 6) / 7).cast("bigint")


def rice_bits(x: Column, b: Column | int) -> Column:
    """Bits of the Rice code with parameter b of x >= 1."""
    b = F.lit(b) if isinstance(b, int) else b
    return (F.floor((x - 1) / F.pow(F.lit(2), b)) + 1 + b).cast("bigint")


def rice_parameter(mean: Column) -> Column:
    """A good Rice parameter for values of this mean: floor(log2(ln 2 * mean)), 0 at least."""
    return F.greatest(F.lit(0), F.floor(F.log2(F.greatest(F.lit(1.0), F.lit(float(np.log(2))) * mean)))).cast("int")


def _pack(values: np.ndarray, widths: np.ndarray) -> bytes:
    """Concatenate the low ``widths`` bits of each value, highest first; zero-padded to bytes."""
    ends = np.cumsum(widths)
    total = int(ends[-1]) if len(ends) else 0
    item = np.repeat(np.arange(len(values)), widths)
    shift = ends[item] - 1 - np.arange(total)
    bits = np.where(shift < 63, (values[item] >> np.minimum(shift, 62)) & 1, 0).astype(np.uint8)
    return np.packbits(bits).tobytes()


def gamma_encode(values: np.ndarray) -> tuple[bytes, int]:
    """(bytes, bits) of values >= 1."""
    v = np.asarray(values, np.int64)
    if len(v) and v.min() < 1:
        raise ValueError("gamma codes start at 1")
    width = np.frexp(v.astype(np.float64))[1].astype(np.int64)  # floor(log2) + 1, exact below 2^53
    return _pack(v, 2 * width - 1), int((2 * width - 1).sum())


#: Bits laid out at once where many strings are coded together; a longer string is laid out alone.
LAID_BITS = 1 << 22


def gamma_encode_cut(values: np.ndarray, starts: np.ndarray) -> tuple[bytes, np.ndarray, np.ndarray]:
    """The strings of ``gamma_encode`` for the stretches of ``values`` that begin at ``starts`` (the first at 0, none
    empty), one after the other: (bytes, offsets of the strings and their end, bits of each)."""
    v = np.asarray(values, np.int64)
    if not len(starts):
        return b"", np.zeros(1, np.int64), np.zeros(0, np.int64)
    if v.min() < 1:
        raise ValueError("gamma codes start at 1")
    width = np.frexp(v.astype(np.float64))[1].astype(np.int64)
    ends = np.cumsum(2 * width - 1)
    stops = np.append(starts[1:], len(v))
    total = ends[stops - 1]
    bits = np.diff(total, prepend=0)
    offsets = np.concatenate([[0], np.cumsum((bits + 7) // 8)])
    last = ends - 1 + np.repeat(8 * offsets[:-1] - (total - bits), stops - starts)  # where a value's lowest bit lies
    out, a = [], 0
    while a < len(starts):
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + LAID_BITS // 8, "right")) - 1)
        laid = np.zeros(8 * int(offsets[b] - offsets[a]), np.uint8)
        x, w, at = (c[starts[a] : stops[b - 1]] for c in (v, width, last - 8 * offsets[a]))
        while len(x):
            laid[at] = x & 1
            live = w > 1
            x, w, at = x[live] >> 1, w[live] - 1, at[live] - 1
        out.append(np.packbits(laid).tobytes())
        a = b
    return b"".join(out), offsets, bits


def gamma_decode(data: bytes, bits: int, n: int) -> np.ndarray:
    """The n values of a gamma-coded string."""
    if not n:
        return np.empty(0, np.int64)
    b = np.unpackbits(np.frombuffer(data, np.uint8))[:bits]
    ones = np.flatnonzero(b)
    first = np.append(ones, bits)[np.searchsorted(ones, np.arange(bits))]  # next set bit at or after each place
    after = (2 * first - np.arange(bits) + 1).tolist()
    starts, at = [], 0
    for _ in range(n):
        starts.append(at)
        at = after[at]
    s = np.asarray(starts)
    lead = first[s]
    width = lead - s + 1
    out = np.zeros(n, np.int64)
    for k in range(int(width.max())):
        live = k < width
        out[live] = out[live] * 2 + b[lead[live] + k]
    return out


def vbyte_encode(values: np.ndarray) -> bytes:
    """Seven bits a byte, low groups first, the high bit on the last byte of a value."""
    v = np.asarray(values, np.int64)
    size = np.maximum(1, -(-np.frexp(v.astype(np.float64))[1].astype(np.int64) // 7))
    item, ends = np.repeat(np.arange(len(v)), size), np.cumsum(size)
    k = np.arange(int(size.sum())) - (ends - size)[item]
    out = ((v[item] >> (7 * k)) & 127) | np.where(k == size[item] - 1, 128, 0)
    return out.astype(np.uint8).tobytes()


def vbyte_decode(data: bytes) -> np.ndarray:
    b = np.frombuffer(data, np.uint8).astype(np.int64)
    last = np.flatnonzero(b & 128)
    first = np.concatenate([[0], last[:-1] + 1]) if len(last) else last
    item = np.searchsorted(last, np.arange(len(b)))
    return np.bincount(item, (b & 127) * (128.0 ** (np.arange(len(b)) - first[item])), len(last)).astype(np.int64) if len(last) else np.empty(0, np.int64)


def rice_encode(values: np.ndarray, b: int) -> tuple[bytes, int]:
    """Unary quotient (ones closed by a zero) and b low bits of each value - 1."""
    v = np.asarray(values, np.int64) - 1
    out: list[int] = []
    for x in v.tolist():
        out += [1] * (x >> b) + [0] + [x >> k & 1 for k in range(b - 1, -1, -1)]
    return np.packbits(np.asarray(out, np.uint8)).tobytes(), len(out)


def rice_decode(data: bytes, bits: int, b: int) -> np.ndarray:
    s = np.unpackbits(np.frombuffer(data, np.uint8))[:bits].tolist()
    out, at = [], 0
    while at < bits:
        q = 0
        while s[at]:
            q, at = q + 1, at + 1
        at += 1
        low = 0
        for _ in range(b):
            low, at = 2 * low + s[at], at + 1
        out.append((q << b) + low + 1)
    return np.asarray(out, np.int64)


def huffman_bits(counts: np.ndarray) -> int:
    """Total bits of an optimal prefix code for symbols with these counts."""
    import heapq

    heap = [int(c) for c in counts if c > 0]
    if len(heap) == 1:
        return heap[0]
    heapq.heapify(heap)
    total = 0
    while len(heap) > 1:
        s = heapq.heappop(heap) + heapq.heappop(heap)
        total += s
        heapq.heappush(heap, s)
    return total
