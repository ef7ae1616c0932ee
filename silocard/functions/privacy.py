"""Local differential privacy on filters, and the noise of the federated exchange."""

from __future__ import annotations

import math
import os
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from silocard.config import EncoderConfig, LdpConfig, no_noise
from silocard.functions import bits
from silocard.functions.encode import arrow, bloom_encode, pack_bits
from silocard.functions.prng import below, digest, draws_local, quarter


def ldp_flip_p(eps: float) -> float:
    """Probability to flip a bit; written so that large budgets do not overflow."""
    if eps <= 0:
        raise ValueError("eps must be positive")
    return 0.0 if no_noise(eps) else math.exp(-eps) / (1 + math.exp(-eps))


def draws(length: int, seed: str, *keys: Column) -> Column:
    """One keyed draw of 32 bits a position; four come from one digest."""
    blocks = F.transform(F.sequence(F.lit(0), F.lit(-(-length // 4) - 1)), lambda j: digest(seed, *keys, j))
    return F.slice(F.flatten(F.transform(blocks, lambda h: F.array(*[quarter(h, i) for i in range(4)]))), 1, length)


def flip_mask(p: float, length: int, seed: str, *keys: Column) -> Column:
    """Positions that a keyed coin flips: those whose draw is below ``p``."""
    if p <= 0:
        return F.array().cast("array<int>")
    low = below(p)

    def run(*columns: pa.Array) -> pa.Array:
        return bits.in_tiles(len(columns[0]), lambda a, b: bits.lists_of(bits.coins(seed, columns, a, b, length, low)))

    return arrow(run, "array<int>")(*[k.cast("string") for k in keys])


def flipped(positions: Column, p: float, length: int, seed: str, *keys: Column) -> Column:
    """Positions after the coins of :func:`flip_mask`."""
    if p <= 0:
        return positions
    low = below(p)

    def run(own: pa.Array, *columns: pa.Array) -> pa.Array:
        return bits.in_tiles(len(own), lambda a, b: bits.lists_of(bits.dense_of(own[a:b], length) ^ bits.coins(seed, columns, a, b, length, low)))

    return arrow(run, "array<int>")(positions, *[k.cast("string") for k in keys])


def xor_positions(a: Column, b: Column) -> Column:
    return F.sort_array(F.concat(F.array_except(a, b), F.array_except(b, a)))


def ldp_flip(positions: Column, eps: float, length: int, seed: str, *keys: Column) -> Column:
    """Randomised response: every bit flips with :func:`ldp_flip_p`. The same key always gets the same answer."""
    return flipped(positions, ldp_flip_p(eps), length, seed, *keys)


def privatize(df: DataFrame, encoder: EncoderConfig, ldp: LdpConfig) -> DataFrame:
    """client_id, record_id, words: encoded and perturbed records of all clients, without a shuffle."""
    encoded = bloom_encode(df, encoder)
    if ldp.rng == "secure" and not no_noise(ldp.eps):
        return flipped_in_kernel(encoded.select("client_id", "record_id", pack_bits(F.col("positions"), encoder.length).alias("words")), ldp, encoder.length)
    noisy = ldp_flip(F.col("positions"), ldp.eps, encoder.length, ldp.seed, F.col("record_id"))
    return encoded.select("client_id", "record_id", noisy.alias("positions")).select("client_id", "record_id", pack_bits(F.col("positions"), encoder.length).alias("words"))


def unpacked_matrix(words: pd.Series, length: int) -> np.ndarray:
    """Packed filters to a 0/1 matrix."""
    if not len(words):
        return np.zeros((0, length), np.uint8)
    raw = np.array(words.tolist(), np.int64).astype("<i8").view(np.uint8).reshape(len(words), -1)
    return np.unpackbits(raw, axis=1, bitorder="little")[:, :length]


def packed_rows(bits: np.ndarray) -> list[np.ndarray]:
    wide = np.zeros((len(bits), -(-bits.shape[1] // 64) * 64), np.uint8)
    wide[:, : bits.shape[1]] = bits
    return list(np.packbits(wide, axis=1, bitorder="little").view("<i8").astype(np.int64))


def flipped_in_kernel(encoded: DataFrame, ldp: LdpConfig, length: int) -> DataFrame:
    """The same step in numpy: with keyed draws bit for bit as in columns, or from the system's randomness."""
    p, secure, seed = below(ldp_flip_p(ldp.eps)), ldp.rng == "secure", ldp.seed

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            bits = unpacked_matrix(batch.words, length)
            if secure:
                coins = np.frombuffer(os.urandom(4 * bits.size), np.uint32).reshape(bits.shape) < p
            else:
                coins = np.array([draws_local(length, seed, r) < p for r in batch.record_id]).reshape(bits.shape)
            yield batch.assign(words=packed_rows(bits ^ coins))

    return encoded.mapInPandas(run, encoded.schema)


def is_adjacent(a: Column, b: Column) -> Column:
    """Whether two filters (positions) differ in one bit."""
    return F.size(F.array_except(a, b)) + F.size(F.array_except(b, a)) == 1


def debiased(observed: Column, p: float) -> Column:
    """Unbiased share of set bits from a share seen after randomised response."""
    return (observed - p) / (1 - 2 * p)


def composition(eps: float, length: int, differing: int) -> dict[str, float]:
    """What the per-bit guarantee means for records that differ in ``differing`` bits."""
    p = ldp_flip_p(eps)
    return {"eps_per_bit": eps, "eps_record": eps * differing, "eps_worst": eps * length, "flip_p": p, "expected_flips": p * length, "ratio": math.inf if p == 0 else (1 - p) / p}


def gaussian_sigma(exposures: Column | float, sensitivity: Column | float, eps: Column | float, delta: Column | float):
    """Noise scale for a number of exposures; grows with exposures and sensitivity, falls with the budget."""
    if isinstance(eps, Column):
        return exposures * sensitivity / eps * F.sqrt(2 * F.log(F.lit(1.25) / delta))
    if no_noise(eps):
        return 0.0
    return exposures * sensitivity / eps * math.sqrt(2 * math.log(1.25 / delta))


def mean_sensitivity(length: int, smallest_cluster: int) -> float:
    """How far one record can move a cluster mean; shrinks as clusters grow."""
    return math.sqrt(length) / max(1, smallest_cluster)


def gaussian(seed: str, *keys: Column) -> Column:
    """A keyed standard normal draw (Box-Muller), rounded so that engines agree."""
    hexed = digest(seed, *keys)
    u1, u2 = (quarter(hexed, 0) + 1) / F.lit(4294967297.0), quarter(hexed, 1) / F.lit(4294967296.0)
    return F.round(F.sqrt(-2 * F.log(u1)) * F.cos(2 * math.pi * u2), 6)
