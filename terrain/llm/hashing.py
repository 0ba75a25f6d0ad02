"""Hashes of words and shingles of whole batches of texts at once, in numpy.

A batch's texts lie in one buffer of UTF-8 bytes. A word's hash is a difference of running sums of byte codes times
powers of an odd number (arithmetic modulo 2**64), shifted back by the word's start, and mixed.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa

_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
#: Bytes of text that are worked on at once; a longer text is worked on by itself.
CHUNK = 1_000_000


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit (splitmix)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


@cache
def _byte_codes() -> np.ndarray:
    return mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))


class Powers:
    """Powers of the base and of its inverse, as long as needed."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, CHUNK + 1)
            for name, base in (("up", _BASE), ("down", _INVERSE)):
                a = np.full(size, base, np.uint64)
                a[0] = 1
                setattr(self, name, np.multiply.accumulate(a))
        return self.up[:n], self.down[:n]


def chunks(column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets) of stretches of a string column without nulls, about CHUNK bytes each."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not len(column):
        return
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, places, data = column.buffers()
    offsets = np.frombuffer(places, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    buffer = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    at = 0
    while at < len(column):
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + CHUNK, "right")) - 1)
        to = min(to, len(column))
        yield at, buffer[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to


def running(data: np.ndarray, powers: Powers) -> np.ndarray:
    """Running sums: out[j] - out[i], shifted by -i, names the bytes i .. j."""
    up, _ = powers.get(len(data) + 1)
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_byte_codes()[data] * up[: len(data)], out=out[1:])
    return out


_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def shingles(data: np.ndarray, offsets: np.ndarray, powers: Powers, width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of windows of `width` words (A-Z lower-cased, parted by ASCII white space) of each text, with repeats, and
    where each text's begin (one more than texts). A text of fewer words has one hash, of all its words; one of none, none."""
    n_docs = len(offsets) - 1
    data = _LOWER[data]
    space = _SPACE[data]
    edge = np.ones(len(data) + 1, bool)
    if len(data):
        edge[1:-1] = space[1:] != space[:-1]
        edge[offsets] = True
    marks = np.flatnonzero(edge)
    starts, ends = marks[:-1], marks[1:]
    real = ~space[starts] & (ends > starts) if len(starts) else np.zeros(0, bool)
    starts, ends = starts[real], ends[real]
    sums, (_, down) = running(data, powers), powers.get(len(data) + 1)
    words = mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))
    per_doc = np.searchsorted(starts, offsets)
    counts = np.diff(per_doc)
    many = np.where(counts >= width, counts - width + 1, (counts > 0).astype(np.int64))
    first = np.concatenate([[0], np.cumsum(many)])
    at = np.repeat(per_doc[:-1], many) + np.arange(first[-1]) - np.repeat(first[:-1], many)
    length = np.repeat(np.minimum(counts, width), many)
    out = np.full(first[-1], width, np.uint64)
    for k in range(width):
        here = k < length
        w = np.where(here, words[np.minimum(at + k, max(len(words) - 1, 0))] if len(words) else 0, np.uint64(0))
        out = np.where(here, mix(out * np.uint64(_BASE) + w), out)
    return out, first if n_docs else np.zeros(1, np.int64)


def distinct_sorted(hashes: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each text's hashes in order and without repeats, and where each text's begin."""
    h = hashes.copy()
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a > 1:
            h[a:b].sort()
    fresh = np.ones(len(h), bool)
    fresh[1:] = h[1:] != h[:-1]
    fresh[first[:-1][first[:-1] < len(h)]] = True
    total = np.concatenate([[0], np.cumsum(fresh)])
    return h[fresh], total[first]


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)
