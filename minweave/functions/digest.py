"""The portable hash in numpy: MD5 of many texts of one length at a time, as the number that ``hashing.uniform`` makes of it."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK = 1 << 15  # hashes computed at once
FEW = 200  # fewer texts than that are digested one by one

_MASK = 0xFFFFFFFF
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_SINES = [int(abs(math.sin(i + 1)) * 2**32) & _MASK for i in range(64)]
_TURNS = [(7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)]


def grids(texts: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, bytes by row and place) for each length in bytes; the texts have no nulls."""
    texts = texts.cast(pa.large_string())
    _, offsets, data = texts.buffers()
    starts = np.frombuffer(offsets, np.int64)[texts.offset : texts.offset + len(texts) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    sizes = np.diff(starts)
    order = np.argsort(sizes, kind="stable")
    for rows in np.split(order, np.flatnonzero(np.diff(sizes[order])) + 1) if len(order) else []:
        size = int(sizes[rows[0]])
        for at in range(0, len(rows), CHUNK):
            part = rows[at : at + CHUNK]
            yield part, raw[starts[part][:, None] + np.arange(size)]


def _block(state: list, words: list, n: int) -> list[np.ndarray]:
    """The state after one block of sixteen words, each an array or a number that all texts share."""
    a, b, c, d = (x.copy() if isinstance(x, np.ndarray) else np.full(n, x, np.uint32) for x in state)
    f, turned = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(64):
        if i < 16:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
            g = i
        elif i < 32:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
            g = (5 * i + 1) % 16
        elif i < 48:
            np.bitwise_xor(b, c, out=f)
            f ^= d
            g = (3 * i + 5) % 16
        else:
            np.invert(d, out=f)
            f |= b
            f ^= c
            g = 7 * i % 16
        f += a
        word, turn = words[g], _TURNS[i // 16][i % 4]
        if isinstance(word, np.ndarray):
            f += word
            f += np.uint32(_SINES[i])
        else:
            f += np.uint32(_SINES[i] + word & _MASK)
        np.left_shift(f, np.uint32(turn), out=turned)
        f >>= np.uint32(32 - turn)
        f |= turned
        f += b
        a, d, c, b, f = d, c, b, f, a
    return [x + (y if isinstance(y, np.ndarray) else np.uint32(y)) for x, y in zip((a, b, c, d), state, strict=True)]


class Digests:
    """Texts of one length, given as a grid of bytes, and what is hashed of them with an ending."""

    def __init__(self, grid: np.ndarray):
        self.n, self.size = grid.shape
        self.grid = grid
        padded = np.zeros((self.n, -(-self.size // 4) * 4), np.uint8)
        padded[:, : self.size] = grid
        self.words = np.ascontiguousarray(padded.view("<u4").T)

    def numbers(self, endings: list[str]) -> np.ndarray:
        """The first thirteen hex digits of md5(text + ending), a row for each ending."""
        ends = [x.encode() for x in endings]
        if self.n * len(ends) < FEW:
            return np.array([[int(hashlib.md5(row.tobytes() + end).hexdigest()[:13], 16) for row in self.grid] for end in ends], np.uint64).reshape(len(ends), self.n)
        out = np.empty((len(ends), self.n), np.uint64)
        most = max(1, CHUNK // max(1, self.n))  # endings digested at once where texts are few
        for size in sorted({len(end) for end in ends}):
            own = [i for i, end in enumerate(ends) if len(end) == size]
            for at in range(0, len(own), most):
                part = own[at : at + most]
                out[part] = self._numbers([ends[i] for i in part])
        return out

    def _numbers(self, ends: list[bytes]) -> np.ndarray:
        total = self.size + len(ends[0])
        blocks = (total + 8) // 64 + 1
        tails = b"".join((bytes(self.size) + end + b"\x80").ljust(64 * blocks - 8, b"\0") + (8 * total).to_bytes(8, "little") for end in ends)
        fixed = np.frombuffer(tails, "<u4").reshape(len(ends), -1)
        words: list = []
        for j, column in enumerate(fixed.T):
            if j < len(self.words):
                words.append((self.words[j][None, :] | column[:, None]).ravel())
            else:
                words.append(int(column[0]) if (column == column[0]).all() else np.repeat(column, self.n))
        state: list = list(_START)
        for at in range(0, len(words), 16):
            state = _block(state, words[at : at + 16], self.n * len(ends))
        first, second = (x.byteswap().astype(np.uint64) for x in state[:2])
        return (first << np.uint64(20) | second >> np.uint64(12)).reshape(len(ends), self.n)

    def uniforms(self, endings: list[str]) -> np.ndarray:
        """Doubles strictly between 0 and 1, those of ``hashing.uniform`` under the portable hash, a row for each ending."""
        return (self.numbers(endings).astype(np.float64) + 1.0) / (2.0**52 + 1)
