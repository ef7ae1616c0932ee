"""Carrying whole rows past an operator, whatever their columns are called."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def quoted(name: str) -> Column:
    return F.col("`" + name.replace("`", "``") + "`")


def packed(df: DataFrame, **more: Column) -> DataFrame:
    """``df`` as one struct column ``row``, beside the columns ``more`` that an operator needs."""
    return df.select(F.struct(*[quoted(c) for c in df.columns]).alias("row"), *[c.alias(k) for k, c in more.items()])


def unpacked(df: DataFrame, names: list[str]) -> DataFrame:
    return df.select(*[F.col("row").getField(c).alias(c) for c in names])
