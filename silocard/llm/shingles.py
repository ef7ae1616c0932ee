"""Word shingles of UTF-8 text as 64-bit hashes, vectorised over a document's bytes."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_BASE = np.uint64(0x9E3779B97F4A7C15)  # odd, so it has an inverse modulo 2**64
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on uint64, so that every bit depends on every other."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def byte_values(folded: bool) -> np.ndarray:
    """A random 64-bit value for each byte; with ``folded``, A-Z share those of a-z."""
    values = mixed((np.arange(256, dtype=np.uint64) + np.uint64(1)) * _BASE)
    if folded:
        values[65:91] = values[97:123]
    return values


class Powers:
    """Powers of the base and of its inverse, grown as longer texts come."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, np.uint64)

    def reach(self, n: int) -> None:
        if n > len(self.up):
            n = max(n, 2 * len(self.up))
            self.up, self.down = (np.multiply.accumulate(np.concatenate(([np.uint64(1)], np.full(n - 1, b)))) for b in (_BASE, _INVERSE))

    def prefix(self, data: np.ndarray, values: np.ndarray | None = None) -> np.ndarray:
        """Sums s so that (s[j] - s[i]) * down[i] depends on data[i:j] alone; ``values`` by number, or else the data are values."""
        self.reach(len(data) + 1)
        out = np.zeros(len(data) + 1, np.uint64)
        np.cumsum((data if values is None else values[data]) * self.up[: len(data)], out=out[1:])
        return out

    def between(self, sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (sums[end] - sums[start]) * self.down[start]


#: Bytes between words: ASCII white space, or all ASCII but letters and digits.
WHITE = np.zeros(256, bool)
WHITE[[0x20, *range(0x09, 0x0E)]] = True
PUNCTUATED = np.zeros(256, bool)
PUNCTUATED[:128] = True
PUNCTUATED[[*range(48, 58), *range(65, 91), *range(97, 123)]] = False


class Shingler:
    """Distinct ``k``-word shingles of a text; a shorter text is one shingle, a text without words has none."""

    def __init__(self, k: int, gaps: np.ndarray) -> None:
        self.k, self.gaps, self.values, self.powers = k, gaps, byte_values(folded=True), Powers()
        self.weights = mixed(np.arange(1, k + 1, dtype=np.uint64) * _BASE) | np.uint64(1)

    def words(self, data: np.ndarray) -> np.ndarray:
        gap = np.ones(len(data) + 2, bool)
        gap[1:-1] = self.gaps[data]
        turns = np.flatnonzero(gap[1:] != gap[:-1])
        start, end = turns[::2], turns[1::2]
        return mixed(self.powers.between(self.powers.prefix(data, self.values), start, end) + (end - start).astype(np.uint64))

    def distinct(self, data: np.ndarray) -> np.ndarray:
        """Sorted uint64 hashes."""
        words = self.words(data)
        n = len(words)
        if n == 0:
            return words
        k = min(self.k, n)
        total = np.full(n - k + 1, np.uint64(k))
        for i in range(k):
            total += words[i : n - k + 1 + i] * self.weights[i]
        hashes = np.sort(mixed(total))
        return hashes[np.concatenate(([True], hashes[1:] != hashes[:-1]))]


def byte_views(column: pa.Array) -> list[np.ndarray]:
    """Each string of an Arrow column as its UTF-8 bytes, without copies; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    if not len(column):
        return []
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, kind)[column.offset : column.offset + len(column) + 1].tolist()
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.empty(0, np.uint8)
    if not column.null_count:
        return [whole[a:b] for a, b in zip(at[:-1], at[1:])]
    valid = column.is_valid().to_pylist()
    return [whole[a:b] if ok else whole[:0] for a, b, ok in zip(at[:-1], at[1:], valid)]
