"""Checks on plans: what may leave a client, and whether a scan reads only what it needs."""

from __future__ import annotations

from pyspark.sql import DataFrame


def output_columns(df: DataFrame) -> list[str]:
    return [a.name() for a in _each(df._jdf.queryExecution().analyzed().output())]


def _each(seq) -> list:
    return [seq.apply(i) for i in range(seq.size())]


def assert_no_leak(df: DataFrame, forbidden: list[str]) -> None:
    """Fail if a forbidden column is among what ``df`` hands on."""
    found = sorted(set(output_columns(df)) & set(forbidden))
    assert not found, f"columns that must stay with the client: {found}"


def cost_model(n_records: int, k: int, local_iters: int, rounds: int, n_ks: int, length: int, clients_drawn: int) -> dict[str, int]:
    """Distance evaluations and bytes exchanged of a federated sweep, before it runs."""
    return {
        "distances": n_records * k * local_iters * rounds * n_ks,
        "bytes_down": clients_drawn * k * length * 4 * rounds * n_ks,
        "bytes_up": clients_drawn * (k * length * 4 + 16 * k) * rounds * n_ks,
        "exposures": rounds * n_ks,
    }
