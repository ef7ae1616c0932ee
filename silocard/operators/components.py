"""Connected components of a distributed edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from silocard.plans.materialize import forget, stored


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of ``edges(a, b)``; a component is named by its least node.

    Rounds of minimum-label exchange with pointer jumping; the label table is
    written after each round. Minima are combined before they are shuffled; the join that
    hands labels along edges is split by Spark where a node has very many.
    """
    both = stored(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    labels = stored(both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("label")).withColumnRenamed("a", "node"), "labels")
    for _ in range(max_rounds):
        heard = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("heard"))
        low = labels.join(heard, "node").select("node", F.col("label").alias("old"), F.least("label", "heard").alias("label"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("further"))
        nxt = stored(low.join(jump, "label", "left").select("node", "old", F.least("label", F.coalesce("further", "label")).alias("label")), "labels")
        done = nxt.filter("label <> old").isEmpty()
        forget(labels)
        labels = nxt.select("node", "label")
        if done:
            break
    else:
        raise RuntimeError("components did not settle")
    forget(both)
    return labels.withColumnRenamed("label", "component")
