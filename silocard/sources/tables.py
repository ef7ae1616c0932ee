"""Reading the given tables; writing and reading encoded sets by client."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event table with ``ts`` as a timestamp, as watermarks need it."""
    return load_table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def read_records(spark: SparkSession, path: str, schema: str, fmt: str = "csv") -> DataFrame:
    """A client's raw records from delimited text with a header, JSON lines or Parquet; malformed lines fail the job."""
    reader = spark.read.schema(schema)
    return (reader.option("header", True).option("mode", "FAILFAST") if fmt == "csv" else reader).format(fmt).load(path)


def write_encoded(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    """One folder a client, so that a round reads only the files of the clients it draws."""
    df.write.mode("overwrite").partitionBy("client_id").format(fmt).save(path)


def read_encoded(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    schema = "record_id long, words array<bigint>, client_id int"
    return spark.read.format(fmt).schema(schema).load(path).select("client_id", "record_id", "words")


def write_curve(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").json(path)
