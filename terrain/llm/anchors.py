"""Places in texts that two occurrences of one long string both name: minima of hashes over sliding windows, in numpy.

Of every `window` successive strings of `length` bytes the ones with the least hash are anchors. A string of
`length + window - 1` bytes holds a whole window, so each of its occurrences has an anchor at the same offset.
"""

from __future__ import annotations

import numpy as np

from .hashing import Powers, mix, running


def _slide(x: np.ndarray, width: int, op: np.ufunc, fill) -> np.ndarray:
    """op over x[i : i + width] for each i with a whole window; running results within blocks of `width` from either side."""
    n = len(x) - width + 1
    if n <= 0:
        return x[:0]
    whole = np.full(-(-len(x) // width) * width, fill, x.dtype)
    whole[: len(x)] = x
    blocks = whole.reshape(-1, width)
    ahead = op.accumulate(blocks, axis=1).ravel()
    back = op.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return op(back[:n], ahead[width - 1 : width - 1 + n])


class Anchored:
    """Anchors of a stretch of texts: place in the stretch (`at`), text (`doc`), place in it (`pos`) and hash."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, powers: Powers, length: int, window: int) -> None:
        self.data, self.offsets = data, offsets
        self.sums, (_, self.down) = running(data, powers), powers.get(len(data) + 1)
        top = np.uint64(2**64 - 1)
        n = len(data)
        if n < length + window - 1:
            self.at = np.zeros(0, np.int64)
        else:
            lengths = np.diff(offsets)
            left = np.repeat(offsets[1:], lengths) - np.arange(n)  # bytes from here to the text's end
            strings = n - length + 1
            h = mix((self.sums[length:] - self.sums[:strings]) * self.down[:strings])
            h = np.minimum(h, top - np.uint64(1)) | np.uint64(1)
            h[left[:strings] < length] = top
            least = _slide(h, window, np.minimum, top)
            least[left[: len(least)] < length + window - 1] = 0
            # the greatest of the minima of all windows that hold a place
            padded = np.zeros(len(least) + 2 * (window - 1), np.uint64)
            padded[window - 1 : window - 1 + len(least)] = least
            self.at = np.flatnonzero((_slide(padded, window, np.maximum, np.uint64(0)) == h) & (h != top))
            self.hash = h[self.at]
        if not len(self.at):
            self.hash = np.zeros(0, np.uint64)
        self.doc = np.searchsorted(offsets, self.at, "right") - 1
        self.pos = self.at - offsets[self.doc]

    def name(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hashes of the bytes start .. end, which know their length."""
        return mix((self.sums[end] - self.sums[start]) * self.down[start] + mix((end - start).astype(np.uint64)))
