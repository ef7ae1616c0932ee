"""K-means over sparse filters as relational operators: seeding, assignment, update, cost.

Centroids are a small table ``(cluster_id, vec, norm2)``; its size is K * L
numbers and is checked before it is broadcast. Beyond the bound, block the data
first (see ``blocking``): the work is n * K * L whatever the join.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from silocard.functions import bits
from silocard.functions.distance import hamming, sq_dist
from silocard.functions.encode import arrow, to_dense
from silocard.plans.materialize import stored

#: Largest centroid table that is broadcast, in bytes.
BROADCAST = 256 << 20
#: Counters that a task of :func:`bit_counts` holds before it hands them on.
COUNTERS = 1 << 21


def norm2(vec: Column) -> Column:
    return F.aggregate(vec, F.lit(0.0), lambda s, x: s + x * x)


def centroids_from(points: DataFrame, length: int) -> DataFrame:
    """Centroids that are given filters: ``points(cluster_id, positions)``."""
    dense = points.select("cluster_id", to_dense(F.col("positions"), length).alias("vec"))
    return dense.withColumn("norm2", norm2(F.col("vec")))


def farthest_first(points: DataFrame, k: int) -> DataFrame:
    """cluster_id, record_id, positions: the least record, then ``k - 1`` times the point farthest from all chosen.

    One pass and one row to the driver a seed; ties fall to the least record.
    """
    rows = points.select("record_id", "positions")
    first = rows.orderBy("record_id").limit(1).collect()
    chosen = [(0, r.record_id, r.positions) for r in first]
    while chosen and len(chosen) < k:
        far = F.lit(None).cast("int")
        for _, _, p in chosen:
            d = hamming(F.col("positions"), F.array(*[F.lit(x) for x in p]).cast("array<int>"))
            far = F.least(far, d)
        best = rows.select(F.max(F.struct(far.alias("d"), (-F.col("record_id")).alias("neg"), "positions")).alias("m")).first().m
        if best is None or best.d == 0:
            break
        chosen.append((len(chosen), -best.neg, best.positions))
    return points.sparkSession.createDataFrame(chosen, "cluster_id int, record_id long, positions array<int>")


def distances(points: DataFrame, centroids: DataFrame, k: int, length: int) -> DataFrame:
    """Every point with every centroid; the centroid table is broadcast after a check of its size."""
    if k * length * 8 > BROADCAST:
        raise ValueError("too many centroids for one broadcast: block the data first")
    d = F.round(sq_dist(F.col("positions"), F.col("vec"), F.col("norm2")), 9)
    return points.crossJoin(F.broadcast(centroids.select("cluster_id", "vec", "norm2"))).withColumn("dist", d)


def assign(points: DataFrame, centroids: DataFrame, k: int, length: int, keys: tuple[str, ...] = ("client_id", "record_id")) -> DataFrame:
    """Nearest centroid of each point, ties to the lowest id: keys, positions, cluster_id, dist.

    Filters are multiplied with all centroids, a tile of rows at a time, so there
    is no shuffle and no row per pair.
    """
    if k * length * 8 > BROADCAST:
        raise ValueError("too many centroids for one broadcast: block the data first")
    table = centroids.select("cluster_id", "vec", "norm2").orderBy("cluster_id").collect()  # k rows, below the bound
    if not table:
        return points.select(*keys, "positions", F.lit(None).cast("int").alias("cluster_id"), F.lit(None).cast("double").alias("dist"))
    shared = points.sparkSession.sparkContext.broadcast((np.array([r.cluster_id for r in table], np.int32), np.array([r.vec for r in table]), np.array([r.norm2 for r in table])))

    def run(column: pa.Array) -> pa.Array:
        ids, vecs, norms = shared.value

        def each(a: int, b: int) -> pa.Array:
            dense = bits.dense_of(column[a:b], length)
            d = np.round(dense.sum(1)[:, None] - 2 * (dense.astype(np.float64) @ vecs.T) + norms, 9)
            at = d.argmin(1)
            return pa.StructArray.from_arrays([pa.array(ids[at]), pa.array(d[np.arange(len(d)), at])], ["cluster_id", "dist"])

        return bits.in_tiles(len(column), each)

    return points.withColumn("near", arrow(run, "struct<cluster_id int, dist double>")(F.col("positions"))).select(*keys, "positions", "near.cluster_id", "near.dist")


def bit_counts(assigned: DataFrame, keys: list[str], length: int) -> DataFrame:
    """keys, pos, n: how many filters of a group set each position, and at ``pos`` -1 how many there are. ``keys`` are ints.

    Added up inside each task first, so a task hands on its counters, not its filters.
    """
    names = [*keys, "pos", "n"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, np.ndarray] = {}

        def out() -> pa.RecordBatch:
            groups = np.array(list(held), np.int32).reshape(len(held), len(keys))
            total = np.stack(list(held.values()))
            at, pos = np.nonzero(total)
            return pa.RecordBatch.from_arrays([*[pa.array(groups[at, i]) for i in range(len(keys))], pa.array((pos - 1).astype(np.int32)), pa.array(total[at, pos])], names)

        for batch in batches:
            own = np.stack([batch.column(i).to_numpy(zero_copy_only=False) for i in range(len(keys))], 1)
            groups, at = np.unique(own, axis=0, return_inverse=True)
            positions, at = batch.column(len(keys)), at.ravel()
            cell = np.repeat(at, np.diff(positions.offsets.to_numpy())).astype(np.int64) * (length + 1) + positions.flatten().to_numpy() + 1
            total = np.bincount(np.concatenate((cell, at.astype(np.int64) * (length + 1))), minlength=len(groups) * (length + 1)).reshape(len(groups), length + 1)
            for key, row in zip(map(tuple, groups.tolist()), total):
                held[key] = held[key] + row if key in held else row
            if len(held) * (length + 1) > COUNTERS:
                yield out()
                held.clear()
        if held:
            yield out()

    parts = assigned.select(*keys, "positions").mapInArrow(run, ", ".join([*[f"{k} int" for k in keys], "pos int", "n long"]))
    return parts.groupBy(*keys, "pos").agg(F.sum("n").alias("n"))


def update(assigned: DataFrame, centroids: DataFrame, length: int) -> DataFrame:
    """Cluster means from an assignment, by counting set bits; an empty cluster keeps its centroid."""
    counted = stored(bit_counts(assigned, ["cluster_id"], length), "counts")  # at most K * L rows
    sizes = counted.filter("pos = -1").select("cluster_id", F.col("n").alias("size"))
    counts = counted.filter("pos >= 0").select("cluster_id", "pos", F.col("n").alias("count"))
    held = counts.join(sizes, "cluster_id").groupBy("cluster_id").agg(
        F.map_from_entries(F.collect_list(F.struct("pos", (F.col("count") / F.col("size")).alias("w")))).alias("weights")
    )
    fresh = F.transform(F.sequence(F.lit(0), F.lit(length - 1)), lambda p: F.coalesce(F.try_element_at("weights", p.cast("int")), F.lit(0.0)))
    joined = centroids.select("cluster_id", F.col("vec").alias("old")).join(held, "cluster_id", "left").join(sizes, "cluster_id", "left")
    out = joined.select("cluster_id", F.when(F.col("size").isNotNull(), fresh).otherwise(F.col("old")).alias("vec"), F.coalesce("size", F.lit(0)).alias("size"))
    return out.withColumn("norm2", norm2(F.col("vec")))


def lloyd(points: DataFrame, centroids: DataFrame, k: int, length: int, passes: int) -> DataFrame:
    """A fixed number of assignment and update passes; each pass's centroids are written, so passes do not pile up in one plan."""
    for _ in range(passes):
        centroids = stored(update(assign(points, centroids, k, length), centroids, length), "centroids")
    return centroids


def inertia(assigned: DataFrame) -> DataFrame:
    return assigned.agg(F.round(F.sum("dist"), 6).alias("inertia"))


def federated_inertia(assigned: DataFrame) -> DataFrame:
    """Within-cluster sum of squares, averaged over clients."""
    per_client = assigned.groupBy("client_id").agg(F.sum("dist").alias("own"))
    return per_client.agg(F.round(F.avg("own"), 6).alias("inertia"), F.count(F.lit(1)).alias("n_clients"))


def top_clusters(assigned: DataFrame, n: int) -> DataFrame:
    """The ``n`` largest clusters of each client."""
    sizes = assigned.groupBy("client_id", "cluster_id").agg(F.count(F.lit(1)).alias("size"))
    rank = F.row_number().over(Window.partitionBy("client_id").orderBy(F.desc("size"), "cluster_id"))
    return sizes.withColumn("rank", rank).filter(F.col("rank") <= n)
