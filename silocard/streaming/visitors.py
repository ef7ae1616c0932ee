"""Streams: distinct visitors by window, sessions, first sights, joins, incremental encoding, silo sketches.

An exact distinct count is not allowed inside a streaming aggregation. Windows
therefore use mergeable sketches, and exactness comes from dropping repeats
within a horizon first. State is bounded by open windows, open sessions or the
keys of the horizon.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from silocard.config import EncoderConfig, LdpConfig
from silocard.functions.privacy import privatize
from silocard.plans.materialize import shared_dir

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def table_files(sf_dir: str, name: str) -> str:
    """A pattern for a table that is one file or a folder of files; a stream takes a file's own path for a folder's."""
    return f"{sf_dir}/{name}.parque[t]"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event table as a stream of files, with a timestamp that watermarks accept."""
    stream = spark.readStream.schema(EVENTS).parquet(table_files(sf_dir, "events"))
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def host_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """silo, host of the page table as a stream of files."""
    pages = spark.readStream.schema("page_id long, url string, html string").parquet(table_files(sf_dir, "pages"))
    return pages.select((F.col("page_id") % 10).alias("silo"), F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"))


def first_hosts(stream: DataFrame) -> DataFrame:
    """Each silo's hosts once; the state is the distinct hosts."""
    return stream.dropDuplicates(["silo", "host"])


def distinct_tumbling(stream: DataFrame, width: str = "1 day", lateness: str = "1 hour") -> DataFrame:
    counted = stream.withWatermark("ts", lateness).groupBy(F.window("ts", width)).agg(F.approx_count_distinct("user_id", 0.02).alias("visitors"))
    return counted.select(F.col("window.start").alias("start"), "visitors")


def distinct_sliding(stream: DataFrame, width: str = "1 day", slide: str = "12 hours", lateness: str = "1 hour") -> DataFrame:
    counted = stream.withWatermark("ts", lateness).groupBy(F.window("ts", width, slide)).agg(F.approx_count_distinct("user_id", 0.02).alias("visitors"))
    return counted.select(F.col("window.start").alias("start"), "visitors")


def session_counts(stream: DataFrame, gap: str = "30 minutes", lateness: str = "1 hour") -> DataFrame:
    sessions = stream.withWatermark("ts", lateness).groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n"))
    return sessions.select("user_id", F.col("session_window.start").alias("start"), "n")


def dedup_exact(stream: DataFrame, keys: list[str], lateness: str = "90 days") -> DataFrame:
    """First sight of each key; a key is remembered for the horizon, so a later return counts again."""
    return stream.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(keys)


def stream_static(stream: DataFrame, table: DataFrame, key: str) -> DataFrame:
    """Events enriched from a static table."""
    return stream.join(table, key, "left")


def stream_stream(stream: DataFrame, first: str = "view", then: str = "purchase", within: str = "1 hour") -> DataFrame:
    """Pairs of events of one user, the second at most ``within`` after the first."""
    a = stream.filter(F.col("event_type") == first).select(F.col("user_id").alias("ua"), F.col("ts").alias("ta"), F.col("event_id").alias("first")).withWatermark("ta", "1 hour")
    b = stream.filter(F.col("event_type") == then).select(F.col("user_id").alias("ub"), F.col("ts").alias("tb"), F.col("event_id").alias("second")).withWatermark("tb", "1 hour")
    return a.join(b, F.expr(f"ua = ub AND tb BETWEEN ta AND ta + INTERVAL {within}")).select("first", "second")


def encode_stream(stream: DataFrame, path: str, encoder: EncoderConfig, ldp: LdpConfig, checkpoint: str):
    """Encode each micro-batch to files by client; keyed draws make a repeated batch the same, and it overwrites its own folder."""

    def write(batch: DataFrame, batch_id: int) -> None:
        privatize(batch, encoder, ldp).write.mode("overwrite").partitionBy("client_id").parquet(f"{path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def silo_state(stream: DataFrame) -> DataFrame:
    """A running distinct count a silo, kept across batches as the set of hashed users' bit positions (linear counting)."""
    bits = 1 << 14

    def step(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held = bytearray(state.get[0]) if state.exists else bytearray(bits // 8)
        for frame in frames:
            for at in frame["place"]:
                held[at >> 3] |= 1 << (at & 7)
        state.update((bytes(held),))
        yield pd.DataFrame({"silo": [key[0]], "n_set": [sum(b.bit_count() for b in held)]})

    at = F.pmod(F.xxhash64("user_id"), F.lit(bits)).cast("int")
    keyed = stream.select((F.col("event_id") % 10).alias("silo"), at.alias("place"))
    return keyed.groupBy("silo").applyInPandasWithState(step, "silo long, n_set long", "held binary", "update", "NoTimeout")


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return what it wrote, as a table."""
    spark = stream.sparkSession
    where = f"{shared_dir(spark)}/stream-{name}-{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", where + "/out").option("checkpointLocation", where + "/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(where + "/out")

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("batch", F.lit(batch_id)).write.mode("append").parquet(where + "/out")

    q = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", where + "/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(where + "/out")


QUERIES = {
    "streaming_visitors": lambda spark, d: drained(distinct_tumbling(event_stream(spark, d)), "tumbling"),
    "streaming_sliding": lambda spark, d: drained(distinct_sliding(event_stream(spark, d)), "sliding"),
    "streaming_session": lambda spark, d: drained(session_counts(event_stream(spark, d)), "session"),
    "streaming_dedup": lambda spark, d: drained(dedup_exact(event_stream(spark, d), ["user_id"]).select("user_id"), "dedup"),
    "streaming_interval_join": lambda spark, d: drained(stream_stream(event_stream(spark, d)), "interval"),
    "streaming_hosts": lambda spark, d: drained(first_hosts(host_stream(spark, d)), "hosts").groupBy("silo").agg(F.count("host").alias("hosts")),
    "streaming_silo_state": lambda spark, d: drained(silo_state(event_stream(spark, d)), "state", "update"),
}

#: First sights over one horizon are exact; the interval join equals the batch join.
ORACLES = {
    "streaming_hosts": "SELECT page_id % 10 AS silo, count(DISTINCT regexp_extract(url, '://([^/?#]*)', 1)) AS hosts FROM pages GROUP BY 1",
    "streaming_dedup": "SELECT DISTINCT user_id FROM events",
    "streaming_interval_join": "SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR",
}
