"""Words of whole batches of texts as numpy arrays: no Python object per word.

A word is a run of bytes other than space and the controls 9 to 13; A-Z count as a-z. All separators are
ASCII, so UTF-8 text can be cut byte by byte.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

_RANDOM = np.random.default_rng(20_231)
_BYTE = _RANDOM.integers(1, 2**63, 256, dtype=np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)
_BYTE[65:91] = _BYTE[97:123]
_SEPARATOR = np.zeros(256, bool)
_SEPARATOR[[32, 9, 10, 11, 12, 13]] = True
#: All of ASCII but letters and digits.
_SIGN = np.array([i < 128 and not chr(i).isalnum() for i in range(256)])
_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 2**64))
#: Bytes that are hashed at once; a longer text is a slice of its own.
SLICE = 1 << 20


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64 bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class _Powers:
    """Powers of the base and of its inverse, as far as they were needed."""

    up = np.ones(0, np.uint64)
    down = np.ones(0, np.uint64)

    @classmethod
    def to(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            size = max(n, SLICE + 1)
            for name, base in (("up", _BASE), ("down", _INVERSE)):
                steps = np.full(size, base, np.uint64)
                steps[0] = 1
                setattr(cls, name, np.multiply.accumulate(steps))
        return cls.up, cls.down


@dataclass
class Words:
    """Words of rows first..first+rows of a batch."""

    first: int
    rows: int
    data: np.ndarray  # bytes of the slice
    start: np.ndarray  # of each word, in data
    end: np.ndarray
    offsets: np.ndarray  # words of row i: offsets[i]:offsets[i+1]
    hash: np.ndarray  # 64 bits a word

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.offsets)


def utf8(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and bytes of an Arrow string array; null is empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = texts.fill_null("") if texts.null_count else texts
    wide = pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type)
    offsets = np.frombuffer(texts.buffers()[1], np.int64 if wide else np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64) if len(texts) else np.zeros(1, np.int64)
    raw = texts.buffers()[2] if len(texts) else None
    data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.zeros(0, np.uint8)
    return offsets, data


def slices(texts: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, offsets from 0, bytes) of runs of whole rows, of about SLICE bytes each."""
    offsets, data = utf8(texts)
    first, n = 0, len(offsets) - 1
    while first < n:
        last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + SLICE, "right")) - 1)
        yield first, offsets[first : last + 1] - offsets[first], data[offsets[first] : offsets[last]]
        first = last


def words(texts: pa.Array) -> Iterator[Words]:
    """The words of each text, slice by slice."""
    for first, offsets, data in slices(texts):
        yield cut(first, offsets, data)


def plain_words(texts: pa.Array) -> Iterator[Words]:
    """As words(), with every ASCII sign a separator too."""
    for first, offsets, data in slices(texts):
        yield cut(first, offsets, data, _SIGN)


def cut(first: int, offsets: np.ndarray, data: np.ndarray, separator: np.ndarray = _SEPARATOR) -> Words:
    n, rows = len(data), len(offsets) - 1
    inside = ~separator[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    before, after = np.empty(n, bool), np.empty(n, bool)
    if n:
        before[0], before[1:] = False, inside[:-1]
        after[-1], after[:-1] = False, inside[1:]
    start = np.flatnonzero(inside & (~before | edge[:n]))
    end = np.flatnonzero(inside & (~after | edge[1:])) + 1
    up, down = _Powers.to(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(_BYTE[data] * up[:n], out=total[1:])
    hashed = mix((total[end] - total[start]) * down[start])
    return Words(first, rows, data, start, end, np.searchsorted(start, offsets).astype(np.int64), hashed)


def shingles(w: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of n words inside a row, and the row offsets; a shorter row gives one run of all its words."""
    counts = w.counts
    made = np.where(counts >= n, counts - n + 1, (counts > 0).astype(np.int64))
    offsets = np.concatenate([[0], np.cumsum(made)])
    row = np.repeat(np.arange(w.rows), made)
    at = w.offsets[row] + (np.arange(offsets[-1]) - offsets[row])
    length = np.minimum(counts, n)[row]
    out = np.zeros(len(at), np.uint64)
    padded = np.concatenate([w.hash, np.zeros(n, np.uint64)])
    for i in range(n):
        out = np.where(i < length, out * _BASE + padded[at + i], out)
    return mix(out + length.astype(np.uint64) * np.uint64(0x9FB21C651E98DF25)), offsets
