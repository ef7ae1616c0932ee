"""Names of the queries that the library offers, with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from silocard import baselines, methods, workloads
from silocard.config import FedConfig
from silocard.streaming import visitors


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The federated estimate over all people, without noise on the exchange."""
    return workloads.whole(spark, sf_dir, "federated", FedConfig(rounds=2))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return methods.QUERIES | baselines.QUERIES | visitors.QUERIES | workloads.QUERIES


def oracle_sql() -> dict[str, str]:
    return methods.ORACLES | baselines.ORACLES | visitors.ORACLES
