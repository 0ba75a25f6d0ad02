"""Burrows-Wheeler transforms of collections of equally long strings, built by shard and merged.

The transform of a collection is kept by suffix length: column j holds, for the suffixes of length j in order, the byte
before each. Column 0 is in the order of the strings; the order of the suffixes of length j + 1 is the order of those of
length j, dealt out stably by the byte before. So two shards are merged without sorting their suffixes again: which
shard each place comes from (the interleave) is refined column by column, reading nothing but both transforms. The same
rounds carry along what neighbours share: dealt to the same byte, they share one byte more than the least that was
shared anywhere between them.
"""

from __future__ import annotations

import numpy as np


def _least_between(x: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """min(x[low : high + 1]) for each pair, by minima over powers of two."""
    level = np.log2(high - low + 1).astype(np.int8)
    out = np.empty(len(low), x.dtype)
    table, width = x, 1
    for k in range(int(level.max(initial=-1)) + 1):
        here = np.flatnonzero(level == k)
        out[here] = np.minimum(table[low[here]], table[high[here] - width + 1])
        table, width = np.minimum(table[:-width], table[width:]), 2 * width
    return out


def _dealt(symbols: np.ndarray, shared: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The stable order by symbol, and what neighbours in it share, from what neighbours shared before (0 for the first)."""
    move = np.argsort(symbols, kind="stable")
    out = np.zeros(len(move), shared.dtype)
    alike = np.flatnonzero(symbols[move[1:]] == symbols[move[:-1]])
    if len(alike):
        out[alike + 1] = 1 + _least_between(shared, move[alike] + 1, move[alike + 1])
    return move, out


class Transform:
    """columns: (length, n) bytes; order: number of the string at each place, sorted by whole strings; shared: how many bytes
    the string at each place shares with the one before it (0 for the first)."""

    def __init__(self, columns: np.ndarray, order: np.ndarray, shared: np.ndarray) -> None:
        self.columns, self.order, self.shared = columns, order, shared

    @classmethod
    def of(cls, strings: np.ndarray, number: np.ndarray) -> Transform:
        """Of a shard: strings (n, length) of bytes, with their numbers."""
        n, length = strings.shape
        columns, order, shared = np.empty((length, n), np.uint8), np.arange(n), np.zeros(n, np.int16)
        by_place = np.ascontiguousarray(strings.T)
        for j in range(length):
            columns[j] = by_place[length - 1 - j][order]
            move, shared = _dealt(columns[j], shared)
            order = order[move]
        return cls(columns, number[order], shared)

    def merged(self, other: Transform) -> Transform:
        """Of both collections together, by refining the interleave."""
        a, b = len(self.order), len(other.order)
        right = np.concatenate([np.zeros(a, bool), np.ones(b, bool)])
        columns, shared = np.empty((len(self.columns), a + b), np.uint8), np.zeros(a + b, np.int16)
        for j in range(len(columns)):
            symbols = columns[j]
            symbols[~right] = self.columns[j]
            symbols[right] = other.columns[j]
            move, shared = _dealt(symbols, shared)
            right = right[move]
        order = np.empty(a + b, self.order.dtype)
        order[~right], order[right] = self.order, other.order
        return Transform(columns, order, shared)

    def classes(self, depth: int) -> np.ndarray:
        """Number of the repeated interval of each string: equal where the first `depth` bytes are."""
        out = np.empty(len(self.order), np.int64)
        out[self.order] = np.cumsum(self.shared < depth)
        return out


def merge_all(shards: list[Transform]) -> Transform:
    """All shards as one, merging neighbours in rounds."""
    while len(shards) > 1:
        shards = [shards[i].merged(shards[i + 1]) if i + 1 < len(shards) else shards[i] for i in range(0, len(shards), 2)]
    return shards[0]
