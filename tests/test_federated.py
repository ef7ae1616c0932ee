"""What leaves a client, clients in parts, blocks, and the measures on results."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from silocard import baselines, workloads
from silocard.config import FedConfig, PurityConfig
from silocard.functions.privacy import unpacked_matrix
from silocard.operators import estimate as E
from silocard.operators import federated, kernels
from silocard.operators.refdummy import pick_references


@pytest.fixture(scope="module")
def small(spark, sf):
    return workloads.encoded_set(spark, sf, 24, False, 1000.0).cache()


def test_no_seed_equals_a_record(spark, sf):
    for spoilt in (False, True):
        encoded = workloads.encoded_set(spark, sf, 60, spoilt, 1000.0)
        dealt, parts = federated.dealt_of(encoded)
        seeds, holders = federated.client_seeds(dealt, parts, {0: 400}, FedConfig(), 500)
        records = unpacked_matrix(encoded.toPandas().words, 500).astype(np.float32)
        sent = np.concatenate(seeds[0])
        nearest = kernels.sq_distances(sent, records).min(1)
        assert len(holders[0]) == 10 and len(sent) > 100
        assert nearest.min() > 5 and 15 < nearest.mean() < 30  # about 24 of 500 bits turned
        bare, _ = federated.client_seeds(dealt, parts, {0: 400}, FedConfig(seed_eps=1000.0), 500)
        assert kernels.sq_distances(np.concatenate(bare[0]), records).min(1).max() == 0  # what the response is there for


def test_nothing_but_the_listed_columns_leaves_a_client():
    allowed = {"grid_id", "block", "k", "client_id", "part", "bits", "n", "n_records", "sizes", "costs", "vecs", "n_ref", "purity"}
    for schema in (federated.SEEDS, federated.UPDATE, federated.SCORE, federated.SIZES):
        assert {c.split()[0] for c in schema.split(", ")} <= allowed


def test_no_task_holds_more_of_a_client_than_a_part(small, monkeypatch):
    monkeypatch.setattr(federated, "PART", 6)
    dealt, parts = federated.dealt_of(small)
    largest = dealt.filter("chunk = 0").groupBy("client_id", "part").count().agg(F.max("count")).first()[0]
    assert max(parts.values()) > 1 and largest <= 12
    assert dealt.filter("chunk = 0").count() == small.count()
    ks = list(range(18, 31, 2))
    for of, near in ((E.estimate_cardinality_central, 2), (E.estimate_cardinality_federated, 4)):
        assert abs(of(small, ks, FedConfig(rounds=2)).first().k_star - 24) <= near


def test_parts_add_up_to_the_clients_means(small, monkeypatch):
    """One pass of a client in parts moves the centroids where one task would: the inertia of the next round is the same."""
    seen = []
    real = kernels.aggregate
    monkeypatch.setattr(kernels, "aggregate", lambda means, sizes, now, mode: seen.append(real(means, sizes, now, mode)) or seen[-1])
    fixed = np.random.default_rng(1).random((5, 500)).astype(np.float32)
    monkeypatch.setattr(kernels, "initial_global", lambda own, ks, config, length, pooled: {k: fixed[:k] for k in ks})
    config = FedConfig(rounds=1, local_iters=2, purity=PurityConfig(dummies_in_fit=False))
    whole = E.purity_curve(small, [5], {0: config}).first()
    want, seen[:] = seen[-1], []
    monkeypatch.setattr(federated, "PART", 6)
    parted = E.purity_curve(small, [5], {0: config}).first()
    assert np.allclose(want[0], seen[-1][0], atol=1e-4) and want[1].tolist() == seen[-1][1].tolist()
    assert whole.distances == parted.distances


def test_blocks_add_up(small):
    blocks = small.withColumn("block", F.when(F.hash("words") % 2 == 0, 1).otherwise(2))
    ks = list(range(6, 19))
    together = E.estimate_cardinality_federated(blocks, ks, FedConfig(rounds=2)).first()
    alone = [E.purity_curve(blocks.filter(F.col("block") == b), ks, {0: FedConfig(rounds=2)}) for b in (1, 2)]
    apart = [E.estimate(c, {0: FedConfig(rounds=2)}, len(ks)).first() for c in alone]
    assert together.n_blocks == 2 and together.k_star == sum(r.k_star for r in apart)
    assert together.purity == pytest.approx(sum(r.purity * n for r, n in zip(apart, [c.agg(F.max("n_ref")).first()[0] for c in alone])) / sum(c.agg(F.max("n_ref")).first()[0] for c in alone), abs=1e-6)


def test_budget_reaches_the_noise(small):
    for kind in ({"clip_norm": 2.0}, {"update_kind": "delta"}, {"agg_mode": "trimmed"}, {}):
        row = E.estimate_cardinality_federated(small, [20, 24, 28], FedConfig(rounds=2, eps_fed=1.0, **kind)).first()
        assert row.sigma > 0 and row.eps_seed == 3.0 and 0 <= row.purity <= 1


def test_references_are_the_least_draws_of_each_client(spark):
    rows = spark.range(5000).select((F.col("id") % 3).cast("int").alias("client_id"), F.col("id").alias("record_id"))
    from silocard.functions.prng import u32_local

    got = {(r.client_id, r.ref_id) for r in pick_references(rows, 0.1).collect()}
    want = set()
    for c in range(3):
        own = sorted(range(c, 5000, 3), key=lambda i: (u32_local("ref", i), i))
        want |= {(c, i) for i in own[: -(-len(own) // 10)]}
    assert got == want


def test_errors_windows_and_gaps(spark):
    rows = [("clean", "central", 1.0, p, 1000.0, 1000.0, k, 10, 0.9, 1, False) for p, k in ((0.0, 14), (0.02, 10), (0.04, 11), (0.06, 20), (0.08, 10))]
    rows += [("clean", "federated", 0.1, p, 1000.0, 1000.0, k, 10, 0.9, 1, False) for p, k in ((0.0, 13), (0.02, 10), (0.04, 10), (0.06, 10), (0.08, 30))]
    result = workloads.with_error(spark.createDataFrame(rows, workloads.RESULT))
    assert {(r.method, r.flip_p): r.rel_error for r in result.collect()}["central", 0.06] == 1.0
    curve = result.select("method", F.col("flip_p").alias("p"), F.col("rel_error").alias("error"))
    found = {(r.method, r.low, r.high, r.points) for r in baselines.windows_of_good(curve, 0.1, ["method"]).collect()}
    assert found == {("central", 0.02, 0.04, 2), ("central", 0.08, 0.08, 1), ("federated", 0.02, 0.06, 3)}
    assert {r.flip_p: r.gap for r in workloads.gap_to_central(result).collect()} == {0.0: -1, 0.02: 0, 0.04: -1, 0.06: -10, 0.08: 20}


def test_cluster_quality_by_hand(spark):
    rows = spark.createDataFrame([(1, "a"), (1, "a"), (1, "b"), (2, "b"), (3, "c")], "truth int, label string")
    row = baselines.cluster_quality(rows, "truth", "label").first()
    assert (row.clusters, row.precision, row.recall) == (3, 0.5, pytest.approx(1 / 3, abs=1e-6)) and row.purity == 0.8


def test_inertia_falls_with_every_centroid(spark, sf):
    e = baselines.encoded_stored(spark, sf)
    values = [r.inertia for r in baselines.prefix_inertia(e, 12).orderBy("k").collect()]
    assert len(values) == 12 and values == sorted(values, reverse=True)


def test_costs_are_as_foretold(spark, sf):
    row = workloads.cost_check(spark, sf, ks=(20, 24)).first()
    assert row.distances == row.foretold_distances and row.exchanged == row.foretold_exchange


def test_records_from_delimited_text(spark, sf, tmp_path):
    from silocard.config import EncoderConfig, LdpConfig
    from silocard.functions.privacy import privatize
    from silocard.sources.fixtures import roster
    from silocard.sources.tables import read_records, write_curve

    r = roster(spark, sf, 24)
    schema = ", ".join(f"{n} {t}" for n, t in r.dtypes)
    words = {x.record_id: x.words for x in privatize(r, EncoderConfig(), LdpConfig(4.0)).collect()}
    for fmt in ("csv", "json", "parquet"):
        r.write.format(fmt).option("header", True).save(str(tmp_path / fmt))
        back = read_records(spark, str(tmp_path / fmt), schema, fmt)
        assert {x.record_id: x.words for x in privatize(back, EncoderConfig(), LdpConfig(4.0)).collect()} == words
    write_curve(r.select("record_id"), str(tmp_path / "curve"))
    assert spark.read.json(str(tmp_path / "curve")).count() == r.count()


def test_encode_stream_writes_what_a_batch_would(spark, sf, tmp_path):
    from silocard.config import EncoderConfig, LdpConfig
    from silocard.functions.privacy import privatize
    from silocard.sources.fixtures import roster
    from silocard.streaming import visitors

    r = roster(spark, sf, 24)
    r.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(r.schema).parquet(str(tmp_path / "in"))
    visitors.encode_stream(stream, str(tmp_path / "out"), EncoderConfig(), LdpConfig(4.0), str(tmp_path / "state")).awaitTermination()
    got = {x.record_id: x.words for x in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert got == {x.record_id: x.words for x in privatize(r, EncoderConfig(), LdpConfig(4.0)).collect()}


def test_dedup_queries_of_a_stream_do_not_share_state(spark, sf):
    from silocard.streaming import visitors

    first, again = (visitors.QUERIES["streaming_hosts"](spark, sf).collect() for _ in range(2))
    assert sorted(first) == sorted(again) and first
