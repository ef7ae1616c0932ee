"""Joins in which a few keys may hold a large share of all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Of how many keys at most the rows are dealt again, from how many rows on a key may be one of them, and over how many tasks.
KEYS, CROWD, SALTS = 10_000, 10_000, 64


def heavy_from(rows: int) -> int:
    """More rows than this make a key heavy: no more than ``KEYS`` keys can have them."""
    return max(CROWD, rows // KEYS)


def met(left: DataFrame, right: DataFrame, keys: list[str], heavy: DataFrame, how: str = "inner") -> DataFrame:
    """``left`` joined to ``right`` on ``keys``; rows of ``left`` with ``heavy`` keys are dealt over ``SALTS`` tasks.

    ``heavy(*keys)`` has at most ``KEYS`` rows (:func:`heavy_from`), so it can be
    broadcast, and the few rows that ``right`` has for each of them are repeated for
    every salt. ``how`` is inner, left_semi or left_anti.
    """
    if heavy.isEmpty():
        return left.join(right, keys, how)
    marked = F.broadcast(heavy.distinct().withColumn("_heavy", F.lit(True)))
    salt = F.when(F.col("_heavy"), F.pmod(F.xxhash64(*left.columns), F.lit(SALTS)).cast("int")).otherwise(0)
    salts = F.when(F.col("_heavy"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    dealt = left.join(marked, keys, "left").withColumn("_salt", salt).drop("_heavy")
    spread = right.join(marked, keys, "left").withColumn("_salt", F.explode(salts)).drop("_heavy")
    return dealt.join(spread, [*keys, "_salt"], how).drop("_salt")
