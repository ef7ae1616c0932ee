"""Keyed draws: the same integers in Spark and in SQL, whatever the partitioning.

A draw is 32 bits of the md5 of a seed and keys; one digest gives four draws.
Predictable by design, so for tests and reproducible runs; the encoder's
``secure`` mode is for production.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = 1 << 32


def digest(*parts: Column | str | int) -> Column:
    return F.md5(F.concat_ws("|", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts]))


def quarter(hexed: Column, i: Column | int) -> Column:
    """The i-th of the four 32-bit draws of a digest."""
    start = i * 8 + 1 if isinstance(i, Column) else F.lit(i * 8 + 1)
    return F.conv(F.substring(hexed, start, F.lit(8)), 16, 10).cast("long")


def u32(*parts: Column | str | int) -> Column:
    return quarter(digest(*parts), 0)


def below(p: float) -> int:
    """Draws under this number happen with probability ``p``."""
    return int(p * SPAN)


def u32_local(*parts: object) -> int:
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:8], 16)


def draws_local(n: int, *parts: object) -> np.ndarray:
    """``n`` draws of one key, in the order of :func:`draw_at`."""
    raw = b"".join(hashlib.md5("|".join(map(str, (*parts, j))).encode()).digest() for j in range(-(-n // 4)))
    return np.frombuffer(raw, ">u4")[:n].astype(np.int64)


def sql_digest(*parts: str) -> str:
    return f"md5(concat_ws('|', {', '.join(parts)}))"


def sql_u32(*parts: str) -> str:
    return f"('0x' || substr({sql_digest(*parts)}, 1, 8))::BIGINT"
