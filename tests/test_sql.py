"""Functions and table functions as SQL users call them."""

from pyspark.sql import functions as F

from silocard import sqlfns, workloads
from silocard.config import EncoderConfig, LdpConfig
from silocard.functions.distance import hamming_words
from silocard.functions.privacy import privatize
from silocard.sources.fixtures import roster


def test_sql_functions(spark, sf):
    sqlfns.register(spark)
    plain = workloads.encoded_set(spark, sf, 24, False, 1000.0)
    plain.createOrReplaceTempView("enc")
    noisy = spark.sql("SELECT record_id, ldp_flip_words(words, 3.0, record_id) AS words FROM enc")
    want = privatize(roster(spark, sf, 24, one_per_client=True), EncoderConfig(), LdpConfig(3.0))
    both = noisy.join(want.select("record_id", F.col("words").alias("w")), "record_id")
    assert both.count() == plain.count() and both.filter("words <> w").count() == 0
    pair = spark.sql("SELECT a.words AS x, b.words AS y, hamming_words(a.words, b.words) AS h FROM enc a JOIN enc b ON a.client_id = b.client_id AND a.record_id < b.record_id")
    assert pair.filter(hamming_words(F.col("x"), F.col("y")) != F.col("h")).count() == 0
    frequency = spark.sql("SELECT bit_frequency(words) AS f FROM enc").first().f
    assert len(frequency) == 500 and sum(frequency) == plain.agg(F.sum(F.aggregate("words", F.lit(0), lambda s, w: s + F.bit_count(w)))).first()[0]
    dummies = spark.sql("SELECT record_id, d.dummy_no, hamming_words(e.words, d.words) AS h FROM enc e, LATERAL make_dummies(e.words, 3, 0.1D) d WHERE record_id < 200")
    assert dummies.count() == 3 * plain.filter("record_id < 200").count() and 20 < dummies.agg(F.avg("h")).first()[0] < 80
    row = spark.sql("SELECT * FROM estimate_cardinality(TABLE(enc) WITH SINGLE PARTITION, 18, 30)").first()
    assert row.n == plain.count() and row.k_star == 24
