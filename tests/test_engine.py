"""The engine against SQL on the smallest tables, privacy of the plan, streams and the driver contract."""

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from silocard import registry, workloads
from silocard.config import EncoderConfig, FedConfig, LdpConfig
from silocard.functions.encode import bloom_contains, bloom_encode, qgrams, tokens_of
from silocard.functions.privacy import privatize
from silocard.operators.components import connected_components
from silocard.operators.estimate import count_components, estimate_cardinality_blocked, estimate_cardinality_central, estimate_cardinality_federated
from silocard.plans.checks import assert_no_leak
from silocard.sources.fixtures import corrupt, roster
from silocard.sources.tables import read_encoded, write_encoded
from silocard.streaming import visitors


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    c.execute("SET timezone = 'UTC'")
    for t in "nation customer part orders lineitem events documents pages benchmark labels conversations embeddings".split():
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def rows_of(frame):
    def plain(v):
        if pd.isna(v):
            return "null"
        if isinstance(v, bool | np.bool_):
            return str(bool(v))
        return str(round(float(v), 6)) if isinstance(v, int | float | np.number) else str(v)

    return sorted(tuple(map(plain, r)) for r in frame[sorted(frame.columns)].itertuples(index=False, name=None))


CHECKED = ["qgram_sets", "numeric_neighbors", "bloom_pack", "ldp_flip", "privatize_kernel", "adjacency", "bit_euclid", "bit_jaccard", "same_person_distance", "dummy_flip_sweep", "radius_prob", "radius_exact", "pick_refs", "dummies", "farthest_first", "kmeans_assign",
           "aggregate_centroids_weighted", "reference_purity", "choose_k", "elbow_k", "hll_registers", "count_min", "clients_cube", "overlap_matrix", "optimal_window", "visitors_session", "asof_purchase", "streaming_dedup"]


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, duck, sf, name):
    got, want = registry.queries()[name](spark, sf).toPandas(), duck.execute(registry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert len(got) == len(want) and rows_of(got) == rows_of(want)


def test_every_twin_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_qgrams_edge_cases(spark):
    df = spark.createDataFrame([("abc",), ("a",), ("",), (None,), ("éàé",)], "s string")
    got = [r.g for r in df.select(qgrams(F.col("s")).alias("g")).collect()]
    assert got == [["ab", "bc"], ["a"], [], [], ["éà", "àé"]]
    assert df.select(qgrams(F.col("s"), pad=True).alias("g")).first().g == ["_a", "ab", "bc", "c_"]


def test_no_false_negatives(spark, sf):
    r = roster(spark, sf, 24, 4)
    config = EncoderConfig()
    e = bloom_encode(r, config).join(r.select("record_id", F.explode(tokens_of(config)).alias("token")), "record_id")
    assert e.filter(~bloom_contains(F.col("positions"), F.col("token"), config)).count() == 0


def test_privatized_rows_leak_nothing_else(spark, sf, tmp_path):
    r = roster(spark, sf, 24, 4)
    encoded = privatize(r, EncoderConfig(), LdpConfig(4.0))
    assert_no_leak(encoded, ["entity_id", "given", "surname", "postcode", "suburb", "gender"])
    with pytest.raises(AssertionError):
        assert_no_leak(r, ["entity_id"])
    secure = privatize(r, EncoderConfig(), LdpConfig(4.0, rng="secure"))
    assert secure.schema == encoded.schema and secure.count() == encoded.count()
    write_encoded(encoded, str(tmp_path / "e"))
    back = read_encoded(spark, str(tmp_path / "e")).filter("client_id = 1")
    assert back.count() == encoded.filter("client_id = 1").count()
    assert "PartitionFilters: [isnotnull(client_id" in back._jdf.queryExecution().toString()


def test_estimates_on_the_small_roster(spark, sf):
    e = workloads.encoded_set(spark, sf, 24, False, 1000.0)
    ks = list(range(18, 31, 2))
    central = estimate_cardinality_central(e, ks, FedConfig()).first()
    federated = estimate_cardinality_federated(e, ks, FedConfig(rounds=2)).first()
    shuffled = estimate_cardinality_federated(e.repartition(7), ks, FedConfig(rounds=2)).first()
    assert central.k_star == 24
    assert abs(federated.k_star - 24) <= 4 and 0 <= federated.purity <= 1 and federated.exposures == 2
    assert (shuffled.k_star, shuffled.purity) == (federated.k_star, federated.purity)
    assert count_components(e, 45).first().n_components == 24
    assert estimate_cardinality_blocked(e, 45, FedConfig()).first().k_star == 24
    noisy = workloads.encoded_set(spark, sf, 24, False, 4.0)
    assert count_components(noisy, 60).first().n_components == 24


def test_corruption_edits_a_fifth(spark, sf):
    r = corrupt(roster(spark, sf, 360))
    share = r.agg(F.avg(F.col("edit").isNotNull().cast("int"))).first()[0]
    assert 0.15 < share < 0.25


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(1, 40)] + [(100, 101), (102, 101), (7, 7)], "a long, b long")
    got = {r.node: r.component for r in connected_components(edges).collect()}
    assert all(got[i] == 1 for i in range(1, 41)) and got[102] == got[100] == 100


def test_streams_equal_batches(spark, sf):
    batch = spark.read.parquet(f"{sf}/events.parquet").agg(F.count_distinct("user_id")).first()[0]
    last = visitors.QUERIES["streaming_silo_state"](spark, sf)
    assert last.filter("silo >= 0").count() == 10 and last.agg(F.max("n_set")).first()[0] <= batch
    windows = visitors.QUERIES["streaming_visitors"](spark, sf)
    assert windows.count() > 20 and windows.agg(F.max("visitors")).first()[0] <= batch * 1.1


def test_flagship(spark):
    import __spark_entry__

    row = __spark_entry__.entry(spark).collect()
    assert len(row) == 1 and row[0].k_star >= 18
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
