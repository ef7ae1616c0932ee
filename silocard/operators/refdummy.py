"""References and dummies: what a client scores a clustering with, without labels."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from silocard.functions.privacy import flipped
from silocard.functions.prng import below, u32


def pick_references(encoded: DataFrame, ratio: float = 0.1, seed: str = "ref", exact: bool = True) -> DataFrame:
    """References of each client: the records with the least keyed draws, a ``ratio`` of them and at least one.

    Draws are counted in 4096 bins first, so that only the bin in which a client's
    share ends is ranked. ``exact=False`` keeps each record by its own draw, without
    a shuffle.
    """
    draw = u32(seed, F.col("record_id"))
    if not exact:
        return encoded.filter(draw < below(ratio)).withColumnRenamed("record_id", "ref_id")
    coarse = F.floor(draw / (1 << 20)).cast("int")
    counted = encoded.groupBy("client_id", coarse.alias("bin")).agg(F.count(F.lit(1)).alias("n"))  # at most 4096 rows a client
    upto = Window.partitionBy("client_id").orderBy("bin")
    placed = counted.withColumn("before", F.sum("n").over(upto) - F.col("n")).withColumn("need", F.ceil(F.round(F.sum("n").over(Window.partitionBy("client_id")) * ratio, 9)))
    cut = placed.filter((F.col("before") < F.col("need")) & (F.col("before") + F.col("n") >= F.col("need"))).select("client_id", F.col("bin").alias("cut"), (F.col("need") - F.col("before")).alias("left"))
    rows = encoded.withColumn("draw", draw).withColumn("bin", F.floor(F.col("draw") / (1 << 20)).cast("int")).join(cut, "client_id")
    below_cut = rows.filter("bin < cut").select(*encoded.columns)
    rank = F.row_number().over(Window.partitionBy("client_id").orderBy("draw", "record_id"))
    at_cut = rows.filter("bin = cut").withColumn("rank", rank).filter("rank <= left").select(*encoded.columns)
    return below_cut.union(at_cut).withColumnRenamed("record_id", "ref_id")


def make_dummies(refs: DataFrame, p: float, low: int = 5, high: int = 10, length: int = 500, seed: str = "dummy") -> DataFrame:
    """client_id, ref_id, dummy_no, positions: flipped copies of each reference, ``low`` to ``high`` of them."""
    many = low + u32(seed, "n", F.col("ref_id")) % (high - low + 1)
    spread = refs.withColumn("dummy_no", F.explode(F.when(many > 0, F.sequence(F.lit(1), many.cast("int"))).otherwise(F.array().cast("array<int>"))))
    turned = flipped(F.col("positions"), p, length, seed, F.col("ref_id"), F.col("dummy_no"))
    return spread.select("client_id", "ref_id", "dummy_no", turned.alias("positions"))


def observed_within(pairs: DataFrame, distance: Column, radius: float) -> DataFrame:
    """Share of dummies within a radius of their reference."""
    return pairs.agg(F.avg((distance <= radius).cast("int")).alias("share"), F.avg(distance).alias("mean_distance"))
