"""Filters in Arrow batches against their column forms, and the roster's spread."""

from pyspark.sql import functions as F

from silocard import methods
from silocard.config import EncoderConfig
from silocard.functions import bits
from silocard.functions import encode as E
from silocard.functions.prng import draws_local
from silocard.operators import kmeans as K
from silocard.sources.fixtures import roster


def test_draws_are_those_of_one_digest_at_a_time():
    keys = ["ldp|7", "ldp|1234567", "é", "x" * 70]
    got = bits.keyed_draws([f"{k}|".encode() for k in keys], 497)
    assert all((row == draws_local(497, k)).all() for k, row in zip(keys, got))


def test_record_filters_equal_those_of_their_tokens(spark):
    config = EncoderConfig()
    rows = [("abab", "x", "north", "0420", "f"), ("", None, "éàé", "1", ""), (None, None, None, None, None), ("abab", "", "north", "0420", None)]
    df = spark.createDataFrame(rows, "given string, surname string, suburb string, postcode string, gender string")
    got = df.select(E.record_positions(config).alias("a"), E.bloom_positions(E.tokens_of(config), config).alias("b")).collect()
    assert len(got) == 4 and all(r.a == r.b for r in got)
    packed = df.select(E.record_positions(config).alias("p")).select("p", E.unpack_bits(E.pack_bits(F.col("p"), 500), 500).alias("q"))
    assert all(r.p == r.q for r in packed.collect())


def test_the_roster_of_small_files_fills_all_cores(spark, sf):
    assert roster(spark, sf).rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism


def test_counters_of_groups_equal_exploded_positions(spark, sf, monkeypatch):
    monkeypatch.setattr(K, "COUNTERS", 2000)  # handed on again and again
    e = methods.encoded_stored(spark, sf)
    a = K.assign(e, methods.start(e), methods.CLUSTERS, 500)
    got = {(r.client_id, r.cluster_id, r.pos): r.n for r in K.bit_counts(a, ["client_id", "cluster_id"], 500).collect()}
    want = {(r.client_id, r.cluster_id, r.pos): r["count"] for r in a.select("client_id", "cluster_id", F.explode("positions").alias("pos")).groupBy("client_id", "cluster_id", "pos").count().collect()}
    want |= {(r.client_id, r.cluster_id, -1): r["count"] for r in a.groupBy("client_id", "cluster_id").count().collect()}
    assert got == want
