"""Filters as arrays inside Arrow batches: what the columns of ``encode`` and ``privacy`` run on.

Everything here is exact: the same positions and the same keyed draws as their SQL
twins. Work is done once a distinct attribute value or in whole matrices, not once a
token and record.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Distinct attribute values whose filters a task keeps, and rows that are dense at once.
KEPT, TILE = 1 << 16, 1024
#: Messages that are digested at once: their words stay in a core's cache.
DIGESTS = 1 << 15

_K = np.floor(np.abs(np.sin(np.arange(1, 65))) * 2.0**32).astype(np.uint64).astype(np.uint32)
_TURN = np.repeat([[7, 12, 17, 22], [5, 9, 14, 20], [4, 11, 16, 23], [6, 10, 15, 21]], 4, axis=0).reshape(4, 4, 4)
_BEGIN = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


def md5_words(block: np.ndarray) -> list[np.ndarray]:
    """The four words of the md5 of padded messages of one block each: ``block`` is (16, n) of little-endian words."""
    a, b, c, d = (np.full(block.shape[1], v, np.uint32) for v in _BEGIN)
    for i in range(64):
        turn, step = i // 16, i % 16
        if turn == 0:
            f, g = d ^ (b & (c ^ d)), step
        elif turn == 1:
            f, g = c ^ (d & (b ^ c)), (5 * step + 1) % 16
        elif turn == 2:
            f, g = b ^ c ^ d, (3 * step + 5) % 16
        else:
            f, g = c ^ (b | ~d), 7 * step % 16
        f += a
        f += _K[i]
        f += block[g]
        s = np.uint32(_TURN[turn, 0, i % 4])
        low = f >> (np.uint32(32) - s)
        f <<= s
        f |= low
        f += b
        a, d, c, b = d, c, b, f
    return [v + np.uint32(first) for v, first in zip((a, b, c, d), _BEGIN)]


def keyed_draws(prefixes: list[bytes], length: int) -> np.ndarray:
    """``length`` draws of 32 bits a prefix, (rows, length): four from the md5 of the prefix with each block's number."""
    blocks = -(-length // 4)
    out = np.empty((len(prefixes), blocks * 4), np.uint32)
    tails = [str(j).encode() for j in range(blocks)]
    sizes = np.array([len(t) for t in tails])
    long = [i for i, p in enumerate(prefixes) if len(p) + sizes[-1] > 55]
    for i in long:
        out[i] = np.frombuffer(b"".join(hashlib.md5(prefixes[i] + t).digest() for t in tails), ">u4")
    by_size: dict[int, list[int]] = {}
    for i, p in enumerate(prefixes):
        if len(p) + sizes[-1] <= 55:
            by_size.setdefault(len(p), []).append(i)
    step = max(1, DIGESTS // blocks)
    for size, rows in by_size.items():
        pattern = np.zeros((blocks, 64), np.uint8)
        for j, t in enumerate(tails):
            pattern[j, size : size + len(t)] = np.frombuffer(t, np.uint8)
            pattern[j, size + len(t)] = 0x80
            pattern[j, 56:58] = np.frombuffer(int(8 * (size + len(t))).to_bytes(2, "little"), np.uint8)
        for at in range(0, len(rows), step):
            own = rows[at : at + step]
            message = np.broadcast_to(pattern, (len(own), blocks, 64)).copy()
            if size:
                message[:, :, :size] = np.frombuffer(b"".join(prefixes[i] for i in own), np.uint8).reshape(len(own), 1, size)
            words = np.ascontiguousarray(message.reshape(-1, 64).view("<u4").T)
            found = np.stack(md5_words(words), 1).byteswap()  # a digest's hex digits are its bytes in order
            out[own] = found.reshape(len(own), blocks * 4)
    return out[:, :length]


def lists_of(dense: np.ndarray) -> pa.Array:
    """Set positions of each row of a 0/1 matrix, ascending."""
    ends = np.concatenate(([0], np.cumsum(dense.sum(1, dtype=np.int64)))).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array((np.flatnonzero(dense) % dense.shape[1]).astype(np.int32)))


def dense_of(positions: pa.ListArray, length: int) -> np.ndarray:
    """Rows of set positions as a 0/1 matrix."""
    sizes = np.diff(positions.offsets.to_numpy())
    dense = np.zeros((len(positions), length), bool)
    dense[np.repeat(np.arange(len(sizes)), sizes), positions.flatten().to_numpy()] = True
    return dense


def in_tiles(n: int, each) -> pa.Array:
    """``each(a, b)`` over the rows, a tile at a time."""
    parts = [each(a, min(a + TILE, n)) for a in range(0, max(n, 1), TILE)]
    return pa.concat_arrays(parts)


def grams_of(text: str, q: int) -> list[str]:
    if not text:
        return []
    return list(dict.fromkeys(text[i : i + q] for i in range(len(text) - q + 1))) if len(text) >= q else [text]


class Filters:
    """Filters of attribute values: each distinct value is hashed once a task."""

    def __init__(self, seed: str, length: int, num_hashes: int, q: int) -> None:
        self.seed, self.length, self.num_hashes, self.q = seed, length, num_hashes, q
        self.tokens: dict[str, np.ndarray] = {}
        self.values: dict[tuple[str, bool], dict[str | None, np.ndarray]] = {}

    def token(self, token: str) -> np.ndarray:
        if token not in self.tokens:
            if len(self.tokens) >= KEPT:
                self.tokens.clear()
            raw = b"".join(hashlib.md5(f"{self.seed}|{j}|{token}".encode()).digest() for j in range(-(-self.num_hashes // 4)))
            self.tokens[token] = np.frombuffer(raw, ">u4")[: self.num_hashes].astype(np.int64) % self.length
        return self.tokens[token]

    def value(self, attribute: str, whole: bool, value: str | None) -> np.ndarray:
        """The packed filter of one value: of its q-grams, or of itself if it is a category."""
        kept = self.values.setdefault((attribute, whole), {})
        if value not in kept:
            if len(kept) >= KEPT:
                kept.clear()
            bits = np.zeros(self.length, bool)
            for gram in ([value] if value else []) if whole else grams_of(value or "", self.q):
                bits[self.token(f"{attribute}:{gram}")] = True
            kept[value] = np.packbits(bits)
        return kept[value]

    def rows(self, attributes: list[tuple[str, bool]], columns: tuple[pa.Array, ...]) -> pa.Array:
        """Positions of the records whose attributes the columns hold."""
        total = np.zeros((len(columns[0]), -(-self.length // 8)), np.uint8)
        for (attribute, whole), column in zip(attributes, columns):
            coded = column.dictionary_encode(null_encoding="encode")
            table = np.stack([self.value(attribute, whole, v) for v in coded.dictionary.to_pylist()]) if len(coded.dictionary) else total
            total |= table[coded.indices.to_numpy()] if len(column) else total
        return in_tiles(len(total), lambda a, b: lists_of(np.unpackbits(total[a:b], axis=1)[:, : self.length]))


def spelt(numbers: pa.ListArray) -> pa.Array:
    """Each row's numbers as text with commas between."""

    def each(a: int, b: int) -> pa.Array:
        own = numbers[a:b]
        at = own.offsets.to_numpy()  # the cast of a slice of lists would turn all of them
        return pc.binary_join(pa.ListArray.from_arrays(pa.array(at - at[0]), own.flatten().cast(pa.string())), ",")

    return in_tiles(len(numbers), each)


def hits(positions: pa.ListArray, probes: np.ndarray) -> np.ndarray:
    """How many of the rows' filters hold all bits of each probe (a 0/1 matrix)."""
    total, many = np.zeros(len(probes), np.int64), probes.sum(1)
    for a in range(0, len(positions), TILE):
        total += ((dense_of(positions[a : a + TILE], probes.shape[1]).astype(np.float32) @ probes.T) >= many).sum(0)
    return total


def packed(positions: pa.ListArray, length: int) -> pa.Array:
    """64-bit words of set positions."""
    words = -(-length // 64)

    def each(a: int, b: int) -> pa.Array:
        raw = np.packbits(dense_of(positions[a:b], words * 64), axis=1, bitorder="little").view("<i8").astype(np.int64)
        return pa.ListArray.from_arrays(pa.array(np.arange(b - a + 1, dtype=np.int32) * words), pa.array(raw.ravel()))

    return in_tiles(len(positions), each)


def unpacked(words: pa.ListArray, length: int) -> pa.Array:
    """Set positions of 64-bit words."""

    def each(a: int, b: int) -> pa.Array:
        raw = words[a:b].flatten().to_numpy().astype("<i8").view(np.uint8).reshape(b - a, -1)
        return lists_of(np.unpackbits(raw, axis=1, bitorder="little")[:, :length])

    return in_tiles(len(words), each)


def prefixes_of(seed: str, keys: tuple[pa.Array, ...], a: int, b: int) -> list[bytes]:
    """What a row's digests begin with; like ``concat_ws``, null keys are left out."""
    rows = zip(*[k[a:b].to_pylist() for k in keys]) if keys else [()] * (b - a)
    return ["".join(f"{p}|" for p in (seed, *row) if p is not None).encode() for row in rows]


def coins(seed: str, keys: tuple[pa.Array, ...], a: int, b: int, length: int, low: int) -> np.ndarray:
    """Which bits a keyed coin flips: those whose draw is below ``low``."""
    return keyed_draws(prefixes_of(seed, keys, a, b), length) < low
