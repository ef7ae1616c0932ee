"""Purity: how well references and their dummies stay together, and nothing else does."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def reference_purity(refs: DataFrame, dummies: DataFrame, records: DataFrame, scope: str = "records_plus_dummies") -> DataFrame:
    """client_id, ref_id, hit, n_dum, n_c, purity.

    ``refs(client_id, ref_id, cluster_id)``, ``dummies(client_id, ref_id,
    dummy_no, cluster_id)`` and ``records(client_id, record_id, cluster_id)`` are
    assigned; counts never leave the client. A reference without dummies has null
    purity; the union in the denominator is never less than the dummies.
    """
    dummy_count = dummies.groupBy("client_id", "ref_id").agg(F.count(F.lit(1)).alias("n_dum"))
    hits = dummies.groupBy("client_id", "ref_id", "cluster_id").agg(F.count(F.lit(1)).alias("hit"))
    inside = []
    if scope != "dummies_only":
        inside.append(records.select("client_id", "cluster_id"))
    if scope != "records":
        inside.append(dummies.select("client_id", "cluster_id"))
    pooled = inside[0] if len(inside) == 1 else inside[0].union(inside[1])
    sizes = pooled.groupBy("client_id", "cluster_id").agg(F.count(F.lit(1)).alias("n_c"))
    joined = (
        refs.select("client_id", "ref_id", "cluster_id")
        .join(dummy_count, ["client_id", "ref_id"], "left")
        .join(hits, ["client_id", "ref_id", "cluster_id"], "left")
        .join(sizes, ["client_id", "cluster_id"], "left")
        .na.fill(0, ["n_dum", "hit", "n_c"])
    )
    denominator = F.greatest(F.col("n_dum") + F.col("n_c") - F.col("hit"), F.col("n_dum"))
    return joined.select("client_id", "ref_id", "hit", "n_dum", "n_c", F.when(F.col("n_dum") > 0, F.col("hit") / denominator).alias("purity"))


def client_purity(by_ref: DataFrame, form: str = "mean") -> DataFrame:
    value: Column = F.avg("purity") if form == "mean" else F.sum("purity")
    return by_ref.groupBy("client_id").agg(F.count("purity").alias("n_ref"), F.round(value, 9).alias("purity"))


def overall_purity(by_client: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """Mean over clients weighted by their numbers of references."""
    value = F.round(F.sum(F.col("n_ref") * F.col("purity")) / F.sum("n_ref"), 9).alias("purity")
    return by_client.groupBy(*keys).agg(value) if keys else by_client.agg(value)


def choose_k(curve: DataFrame, tie_tol: float = 1e-9, keys: tuple[str, ...] = ()) -> DataFrame:
    """The smallest k within ``tie_tol`` of the best purity; how many ks tie, and whether the choice is at the grid's edge.

    ``curve(*keys, k, purity)``; one row a key.
    """
    group = Window.partitionBy(*keys) if keys else Window.partitionBy(F.lit(0))
    near = curve.withColumn("best", F.max("purity").over(group)).withColumn("near", F.col("purity") >= F.col("best") - tie_tol)
    out = near.groupBy(*keys).agg(
        F.min(F.when(F.col("near"), F.col("k"))).alias("k_star"), F.max("purity").alias("purity"),
        F.sum(F.col("near").cast("int")).alias("plateau_width"), F.min("k").alias("k_low"), F.max("k").alias("k_high"),
    )
    return out.select(*keys, "k_star", "purity", "plateau_width", F.col("k_star").isin(F.col("k_low"), F.col("k_high")).alias("k_at_edge"))
