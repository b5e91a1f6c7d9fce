"""Words of whole texts and hashes of words and word windows, over Arrow buffers.

A word is a run of bytes other than space and \\t \\n \\v \\f \\r in the UTF-8 text. A word's hash is
a polynomial of its bytes, taken from running sums over the buffer, then mixed; words beyond
``LONG_WORD`` bytes get a cryptographic one, as a polynomial modulo 2**64 can be fooled there. A
window's hash is a polynomial of its words' mixed hashes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
LONG_WORD = 256
_BYTE_BASE, _WORD_BASE = 0x9E3779B97F4A7C15 | 1, 0xD1342543DE82EF95 | 1
_CHUNK = 1 << 19


class _Powers:
    """Powers of an odd base modulo 2**64 and of its inverse, grown on demand."""

    def __init__(self, base: int):
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.zeros(0, U)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            n = max(n, 2 * len(self.up))
            made = []
            for base in (self.base, self.inverse):
                steps = np.full(n, base, U)
                steps[0] = 1
                made.append(np.multiply.accumulate(steps))
            self.up, self.down = made
        return self.up[:n], self.down[:n]


_BYTES, _WORDS = _Powers(_BYTE_BASE), _Powers(_WORD_BASE)


def mix(x: np.ndarray, salt: int = 0) -> np.ndarray:
    """A bijective scrambling of 64-bit numbers (the public splitmix finalizer)."""
    x = x + U((salt * 0x9E3779B97F4A7C15 + 0x9E3779B97F4A7C15) % (1 << 64))
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


_ALPHANUMERIC = np.array([chr(c).isalnum() or c > 127 for c in range(256)])


@dataclass
class Words:
    """Words of a batch of texts, in order. Text k has the words first[k] to first[k + 1]."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    first: np.ndarray
    hash: np.ndarray

    def text(self, a: int, b: int) -> bytes:
        return self.data[self.start[a] : self.end[b - 1]].tobytes()


def words_of(texts: pa.Array, lower: bool = False, alphanumeric: bool = False) -> Words:
    """``lower`` turns A-Z to lower case, nothing else; ``alphanumeric`` parts words at all other ASCII. Nulls are empty texts."""
    texts = texts.cast(pa.large_string()).fill_null("")
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    whole = texts.buffers()[2]
    data = np.frombuffer(whole, np.uint8)[offsets[0] : offsets[-1]] if whole is not None and len(offsets) else np.zeros(0, np.uint8)
    offsets = offsets - (offsets[0] if len(offsets) else 0)
    if lower:
        data = data + ((data >= 65) & (data <= 90)).view(np.uint8) * np.uint8(32)
    inside = _ALPHANUMERIC[data] if alphanumeric else (data != 32) & ((data < 9) | (data > 13))
    opens, closes = inside.copy(), inside.copy()
    opens[1:] &= ~inside[:-1]
    closes[:-1] &= ~inside[1:]
    edges = offsets[(offsets > 0) & (offsets < len(data))]
    opens[edges] = inside[edges]
    closes[edges - 1] = inside[edges - 1]
    start, end = np.flatnonzero(opens), np.flatnonzero(closes) + 1
    return Words(data, start, end, np.searchsorted(start, offsets), _hashes(data, start, end))


def _hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    out = np.empty(len(start), U)
    a = 0
    while a < len(start):
        b = max(a + 1, int(np.searchsorted(end, start[a] + _CHUNK)))
        low, high = start[a], end[b - 1]
        up, down = _BYTES.upto(int(high - low) + 1)
        sums = np.zeros(high - low + 1, U)
        np.cumsum((data[low:high].astype(U) + U(1)) * up[: high - low], out=sums[1:])
        s, e = start[a:b] - low, end[a:b] - low
        out[a:b] = mix((sums[e] - sums[s]) * down[s] ^ ((e - s).astype(U) << U(48)))
        a = b
    for k in np.flatnonzero(end - start > LONG_WORD):
        out[k] = int.from_bytes(hashlib.blake2b(data[start[k] : end[k]].tobytes(), digest_size=8).digest(), "little")
    return out


def window_hashes(hashes: np.ndarray, n: int, salt: int = 0) -> np.ndarray:
    """The hash of the n words from each position on; positions with fewer words after them have none."""
    if len(hashes) < n:
        return np.zeros(0, U)
    up, down = _WORDS.upto(len(hashes) + 1)
    sums = np.zeros(len(hashes) + 1, U)
    np.cumsum(mix(hashes, salt) * up[: len(hashes)], out=sums[1:])
    return mix((sums[n:] - sums[:-n]) * down[: len(sums) - n], salt + n)


def in_chunks(batches: Iterator[pa.RecordBatch], text: int, limit: int = 1 << 23) -> Iterator[pa.RecordBatch]:
    """The batches cut to at most ``limit`` bytes of column ``text``, or one row."""
    for batch in batches:
        sizes = pc.binary_length(batch.column(text)).fill_null(0).to_numpy(zero_copy_only=False)
        sums = np.cumsum(sizes.astype(np.int64))
        a = 0
        while a < len(sums):
            b = max(a + 1, int(np.searchsorted(sums, (sums[a - 1] if a else 0) + limit, side="right")))
            yield batch.slice(a, b - a)
            a = b


def packed(arrays: list[np.ndarray]) -> pa.Array:
    """A binary column of little-endian arrays."""
    return pa.array([x.tobytes() for x in arrays], pa.binary())
