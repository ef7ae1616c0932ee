"""Whole jobs: no pair, no person and no row is left out."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from silocard import baselines, workloads
from silocard.config import FedConfig
from silocard.operators.estimate import estimate_cardinality_blocked, near_pairs


def encoded_of(spark, bits):
    padded = np.zeros((len(bits), 512), np.uint8)
    padded[:, : bits.shape[1]] = bits
    words = np.packbits(padded, axis=1, bitorder="little").view("<i8")
    return spark.createDataFrame([(i % 3, i, w.tolist()) for i, w in enumerate(words)], "client_id int, record_id long, words array<long>")


@pytest.mark.parametrize("radius", [0, 1, 3, 45, 60])
def test_near_pairs_finds_every_pair_within_the_radius(spark, radius):
    rng = np.random.default_rng(radius)
    base = rng.integers(0, 2, (6, 500))
    rows = [base]
    for apart in (1, radius, radius + 1):
        for _ in range(8):
            far = base.copy()
            for r in far:
                r[rng.permutation(500)[:apart]] ^= 1
            rows.append(far)
    bits = np.unique(np.concatenate(rows), axis=0)
    d = (bits[:, None] != bits[None]).sum(2)
    want = {(i, j): d[i, j] for i in range(len(bits)) for j in range(i) if d[i, j] <= radius}
    got = {(r.b, r.a): r.apart for r in near_pairs(encoded_of(spark, bits), radius, 500).collect()}
    assert got == want and (radius == 0 or want)


def test_a_block_of_more_than_twelve_people(spark):
    rng = np.random.default_rng(8)
    people, base = 20, rng.integers(0, 2, 500)
    bits = np.repeat(np.stack([base] * people), 10, axis=0)
    for i in range(people):  # each person 44 bits from any other, so all are one block
        bits[10 * i : 10 * i + 10, 22 * i : 22 * i + 22] ^= 1
    row = estimate_cardinality_blocked(encoded_of(spark, bits), 45, FedConfig()).first()
    assert row.n_blocks == 1 and row.k_star == people


@pytest.mark.parametrize("name", ["hll_builtin", "theta_builtin"])
def test_sketches_see_all_orders(spark, sf, name):
    people = spark.read.parquet(f"{sf}/orders.parquet").join(spark.read.parquet(f"{sf}/customer.parquet"), F.expr("o_custkey = c_custkey")).select("o_custkey").distinct().count()
    small = "/root/testdata/sf0.01"
    more = spark.read.parquet(f"{small}/orders.parquet").join(spark.read.parquet(f"{small}/customer.parquet"), F.expr("o_custkey = c_custkey")).select("o_custkey").distinct().count()
    assert more > 360
    for d, n in ((sf, people), (small, more)):
        row = baselines.QUERIES[name](spark, d).first()
        assert row.exact == n and abs(row.estimate - n) < 0.1 * n


def test_workloads_take_the_full_lists_and_k_from_the_data(spark, sf, monkeypatch):
    asked = []
    monkeypatch.setattr(workloads, "measured", lambda s, d, people, spoilt, ks, points, **fed: asked.append((ks, points)) or s.range(0))
    for name, n in (("w1_flip_by_fraction", 187), ("w2_flip_by_eps_ldp", 357), ("w3_fraction_by_eps_ldp", 70), ("w4_fraction_by_eps_fed", 70), ("w5_flip_by_eps_fed", 357)):
        asked.clear()
        workloads.QUERIES[name](spark, sf)
        assert [(ks, len(set(points))) for ks, points in asked] == [(None, n)] * 2


def test_the_range_of_k_comes_from_the_data(spark, sf):
    got = workloads.measured(spark, sf, 60, False, None, [("central", 1.0, 0.04, 1000.0, 1000.0)]).first()
    assert got.truth == 60 and 36 < got.k_star <= 62  # beyond the fixed band; the estimate itself is 59
