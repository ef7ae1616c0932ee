"""Records to Bloom filters, as columns: tokens, positions, packed words, membership, error rates."""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from silocard.config import EncoderConfig
from silocard.functions import bits
from silocard.functions.prng import digest, quarter


def qgrams(col: Column, q: int = 2, pad: bool = False, fold: bool = False, tag: str | None = None) -> Column:
    """Distinct substrings of length ``q``; a shorter string is its own; null and '' have none."""
    text = F.lower(col) if fold else col
    if pad:
        text = F.when(F.length(text) > 0, F.concat(F.lit("_" * (q - 1)), text, F.lit("_" * (q - 1)))).otherwise(text)
    whole = F.when(F.length(text) > 0, F.array(text)).otherwise(F.array().cast("array<string>"))
    grams = F.when(
        F.length(text) >= q, F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(text) - q + 1), lambda i: F.substring(text, i, F.lit(q))))
    ).otherwise(whole)
    return F.transform(grams, lambda g: F.concat(F.lit(tag + ":"), g)) if tag else grams


def numeric_neighbors(col: Column, step: float, width: float, tag: str | None = None) -> Column:
    """Grid values within ``width`` of a number, as tokens; null has none."""
    low, high = F.floor((col - width) / step), F.floor((col + width) / step)
    grid = F.transform(F.sequence(low.cast("long"), high.cast("long")), lambda i: F.concat(F.lit(f"{tag}:" if tag else ""), i.cast("string")))
    return F.when(col.isNotNull(), grid).otherwise(F.array().cast("array<string>"))


def category_token(col: Column, tag: str) -> Column:
    return F.when(F.length(col) > 0, F.array(F.concat(F.lit(tag + ":"), col))).otherwise(F.array().cast("array<string>"))


def tokens_of(config: EncoderConfig) -> Column:
    """All attributes' tokens of a record, tagged by attribute."""
    parts = [qgrams(F.col(a), config.q, tag=a) for a in config.strings] + [category_token(F.col(a), a) for a in config.categories]
    return F.concat(*parts)


def bloom_positions(tokens: Column, config: EncoderConfig) -> Column:
    """Sorted distinct positions of ``num_hashes`` keyed hashes of every token."""
    blocks = range(-(-config.num_hashes // 4))

    def of(token: Column) -> Column:
        found = []
        for j in blocks:
            hexed = digest(config.seed, j, token)
            found += [quarter(hexed, i) % config.length for i in range(min(4, config.num_hashes - 4 * j))]
        return F.array(*found).cast("array<int>")

    return F.sort_array(F.array_distinct(F.flatten(F.transform(tokens, of))))


def record_positions(config: EncoderConfig) -> Column:
    """:func:`bloom_positions` of :func:`tokens_of`, in Arrow batches: each distinct attribute value is hashed once a batch and joined by table."""
    attributes = [(a, False) for a in config.strings] + [(a, True) for a in config.categories]
    filters = bits.Filters(config.seed, config.length, config.num_hashes, config.q)

    def run(*columns: pa.Array) -> pa.Array:
        return filters.rows(attributes, columns)

    return arrow(run, "array<int>")(*[F.col(a).cast("string") for a, _ in attributes])


def arrow(run, to: str):
    """A function of Arrow arrays as a function of columns."""
    return F.arrow_udf(run, to, F.ArrowUDFType.SCALAR)


def bloom_positions_fast(tokens: Column, config: EncoderConfig) -> Column:
    """As :func:`bloom_positions` with two 64-bit hashes a token instead of md5: h1 + i * h2. Not the same positions."""
    many = F.lit(config.length)

    def of(token: Column) -> Column:
        h1, h2 = F.xxhash64(token, F.lit(config.seed)), F.xxhash64(F.lit(config.seed), token)
        return F.transform(F.sequence(F.lit(0), F.lit(config.num_hashes - 1)), lambda i: F.pmod(F.pmod(h1, many) + i * F.pmod(h2, many), many).cast("int"))

    return F.sort_array(F.array_distinct(F.flatten(F.transform(tokens, of))))


def pack_bits(positions: Column, length: int) -> Column:
    """Set positions to 64-bit words."""

    def run(column: pa.Array) -> pa.Array:
        return bits.packed(column, length)

    return arrow(run, "array<bigint>")(positions)


def unpack_bits(words: Column, length: int) -> Column:
    """64-bit words to sorted set positions."""

    def run(column: pa.Array) -> pa.Array:
        return bits.unpacked(column, length)

    return arrow(run, "array<int>")(words)


def to_dense(positions: Column, length: int) -> Column:
    return F.transform(F.sequence(F.lit(0), F.lit(length - 1)), lambda p: F.array_contains(positions, p).cast("double"))


def bloom_encode(df: DataFrame, config: EncoderConfig, fast: bool = False) -> DataFrame:
    """client_id, record_id, positions: one record, one filter; nothing else of the record survives."""
    positions = bloom_positions_fast(tokens_of(config), config) if fast else record_positions(config)
    return df.select("client_id", "record_id", positions.alias("positions"))


def bloom_encode_each(df: DataFrame, config: EncoderConfig) -> DataFrame:
    """One filter an attribute, laid side by side: positions of the i-th attribute are offset by i * length."""
    parts = [qgrams(F.col(a), config.q, tag=a) for a in config.strings] + [category_token(F.col(a), a) for a in config.categories]
    shifted = [F.transform(bloom_positions(p, config), lambda x, o=i * config.length: x + o) for i, p in enumerate(parts)]
    return df.select("client_id", "record_id", F.concat(*shifted).alias("positions"))


def bloom_contains(positions: Column, token: Column, config: EncoderConfig) -> Column:
    """False: definitely not in; true: probably in. For filters without noise."""
    return F.size(F.array_except(bloom_positions(F.array(token), config), positions)) == 0


def bloom_fpr(length: Column, num_hashes: Column, elements: Column) -> Column:
    return F.pow(1 - F.exp(-num_hashes * elements / length), num_hashes)


def best_num_hashes(length: int, elements: int) -> int:
    return max(1, round(length / elements * math.log(2)))


def size_for_fpr(elements: int, fpr: float) -> int:
    """Filter length at the best number of hashes for a wanted false-positive rate."""
    return math.ceil(-elements * math.log(fpr) / math.log(2) ** 2)
