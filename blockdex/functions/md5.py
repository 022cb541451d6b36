"""MD5 of many short messages at once in numpy: the numbers of ``functions.text.hash60``."""

from __future__ import annotations

from collections.abc import Sequence
from hashlib import md5
from math import floor, sin

import numpy as np
import pyarrow as pa

#: Bytes of a message that fit one block of MD5.
ONE_BLOCK = 55
#: Messages hashed together: their arrays stay in a core's cache.
TOGETHER = 8192
_ADDED = [floor(abs(sin(i + 1)) * (1 << 32)) for i in range(64)]
_TURNS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
_PLACE = ((1, 0), (5, 1), (3, 5), (7, 0))
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


def block_heads(words: Sequence[np.ndarray | int], n: int) -> np.ndarray:
    """The first 60 bits of the digests of n one-block messages, given as the block's 16 words: each an array
    (uint32) of n numbers, or one number that all messages share."""
    a, b, c, d = (np.full(n, x, np.uint32) for x in _START)
    f = np.empty(n, np.uint32)
    for i in range(64):
        kind = i // 16
        if kind == 0:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif kind == 1:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif kind == 2:
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            np.bitwise_not(d, out=f)
            f |= b
            f ^= c
        times, more = _PLACE[kind]
        word = words[(times * i + more) % 16]
        a += f
        if isinstance(word, np.ndarray):
            a += word
            word = 0
        a += np.uint32((_ADDED[i] + word) & 0xFFFFFFFF)
        turn = _TURNS[kind][i % 4]
        np.right_shift(a, np.uint32(32 - turn), out=f)
        a <<= np.uint32(turn)
        a |= f
        a += b
        a, b, c, d = d, a, b, c
    a += np.uint32(_START[0])
    b += np.uint32(_START[1])
    return ((a.byteswap().astype(np.uint64) << np.uint64(32)) | b.byteswap()) >> np.uint64(4)


def ids60(names: list[str]) -> np.ndarray:
    """``hash60`` of every name."""
    text = pa.array(names, pa.large_string())
    out = np.empty(len(names), np.int64)
    if not len(names):
        return out
    offsets = np.frombuffer(text.buffers()[1], np.int64, len(names) + 1)
    data = np.frombuffer(text.buffers()[2] or b"", np.uint8)
    size = np.diff(offsets)
    for i in np.flatnonzero(size > ONE_BLOCK).tolist():
        out[i] = int(md5(names[i].encode()).hexdigest()[:15], 16)
    short = np.flatnonzero(size <= ONE_BLOCK)
    for at in range(0, len(short), TOGETHER):
        now = short[at : at + TOGETHER]
        n, length = len(now), size[now]
        block = np.zeros((n, 64), np.uint8)
        row = np.repeat(np.arange(n), length)
        col = np.arange(len(row)) - np.repeat(np.cumsum(length) - length, length)
        block[row, col] = data[offsets[now][row] + col]
        block[np.arange(n), length] = 0x80
        used = int(length.max()) // 4 + 1
        lanes = np.ascontiguousarray(block.view("<u4")[:, :used].T)
        words = [*lanes, *[0] * (14 - used), (8 * length).astype(np.uint32), 0]
        out[now] = block_heads(words, n).astype(np.int64)
    return out


class Places:
    """Hashes of ``seed/document/position`` for occurrences under many seeds; the parts of the messages that
    seeds of equal length share are laid out once.  All documents' numbers have one length in digits, and all positions'."""

    def __init__(self, documents: np.ndarray, positions: np.ndarray, digits: int):
        """``documents`` has one row of characters for each occurrence."""
        n, wide = documents.shape
        self.n, self.size = n, wide + digits + 2
        self.tail = np.empty((n, self.size + 1), np.uint8)
        self.tail[:, 0] = self.tail[:, wide + 1] = ord("/")
        self.tail[:, 1 : wide + 1] = documents
        for j in range(digits):
            self.tail[:, wide + 2 + j] = positions // 10 ** (digits - 1 - j) % 10 + ord("0")
        self.tail[:, self.size] = 0x80
        self.laid: dict[int, list] = {}

    def heads(self, seed: int) -> np.ndarray:
        s = str(seed).encode()
        size = len(s) + self.size
        if size > ONE_BLOCK:
            raise ValueError("a message of more than one block")
        if len(s) not in self.laid:
            used = size // 4 + 1
            block = np.zeros((self.n, 4 * used), np.uint8)
            block[:, len(s) : size + 1] = self.tail
            self.laid[len(s)] = [*np.ascontiguousarray(block.view("<u4").T), *[0] * (14 - used), 8 * size, 0]
        words = list(self.laid[len(s)])
        for k in range(0, len(s), 4):
            words[k // 4] = words[k // 4] | np.uint32(int.from_bytes(s[k : k + 4], "little"))
        return block_heads(words, self.n)
