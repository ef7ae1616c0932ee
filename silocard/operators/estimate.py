"""Cardinality estimates: federated, central, coarse-to-fine, and by blocks."""

from __future__ import annotations

import warnings
from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from silocard.config import NO_NOISE, FedConfig, no_noise
from silocard.functions.distance import hamming_words
from silocard.functions.encode import arrow
from silocard.functions.privacy import unpacked_matrix
from silocard.operators import central as central_kernel
from silocard.operators import kernels, near
from silocard.operators.components import connected_components
from silocard.operators.federated import all_seeds, as_central, dealt_of, exposures, ks_in_chunks, run_rounds
from silocard.operators.purity import choose_k
from silocard.plans.materialize import forget, stored

#: Widest radius within which pairs meet in segments; nodes of a group whose pairs one task compares, and nodes that the bounds are fitted on.
NARROW, GROUP, SAMPLE = 15, 50_000, 4000
PAIRS = "a long, b long, apart int"
CROWDS = "node long, words array<long>, crowd long, kin long, middle array<long>, reach int"
CURVE = "grid_id int, block int, k int, purity double, n_ref long, exchanged long, distances long, sigma double"


def _by_block(encoded: DataFrame, ks) -> dict[int, list[int]]:
    """``ks`` by block: as given, or the same ones for every block."""
    if isinstance(ks, dict):
        return ks
    blocks = [r.block for r in encoded.select("block").distinct().collect()] if "block" in encoded.columns else [0]
    return dict.fromkeys(blocks, list(ks))


def _checked(encoded: DataFrame, ks) -> dict[int, list[int]]:
    ks = _by_block(encoded, ks)
    if not ks or not all(ks.values()) or min(map(min, ks.values())) < 1:
        raise ValueError("ks must be positive")
    return ks


def purity_curve(encoded: DataFrame, ks, grid: dict[int, FedConfig], length: int = 500) -> DataFrame:
    """grid_id, block, k, purity and what it cost, for every grid point, block and k; ``ks`` is a list, or lists by block.

    ``encoded(client_id, record_id, words)`` may have a ``block int``; without it all is block 0.
    """
    ks = _checked(encoded, ks)
    if any(not no_noise(c.eps_fed) and c.eps_fed / exposures(c, max(map(len, ks.values()))) > 1 for c in grid.values()):
        warnings.warn("the bound behind the noise scale holds for a budget of at most 1 a release", stacklevel=2)
    dealt, parts = dealt_of(encoded)
    dealt, n_ks = dealt.cache(), max(map(len, ks.values()))
    seeds, rows = all_seeds(dealt, parts, ks, grid, length), []
    for chunk in ks_in_chunks(ks, len(grid), len(parts), length):
        for (g, b, k), (value, n_ref, cost) in run_rounds(dealt, parts, seeds, chunk, grid, length, n_ks).items():
            rows.append((g, b, k, round(float(value), 9), n_ref, int(cost["exchanged"]), int(cost["distances"]), float(cost["sigma"])))
    dealt.unpersist()
    return encoded.sparkSession.createDataFrame(rows, CURVE)


def pooled(encoded: DataFrame) -> DataFrame:
    """All clients' filters as one client's: what the central baseline sees. This leaves the trust boundary."""
    return encoded.withColumn("client_id", F.lit(0))


def central_curve(encoded: DataFrame, ks, grid: dict[int, FedConfig], length: int = 500) -> DataFrame:
    central = {g: as_central(replace(c, purity=replace(c.purity, count_scope="records") if c.purity.count_scope == "records_plus_dummies" else c.purity)) for g, c in grid.items()}
    if not all(map(central_kernel.covers, central.values())):
        return purity_curve(pooled(encoded), ks, central, length)
    ks = _checked(encoded, ks)
    spark, blocks = encoded.sparkSession, sorted(ks)
    if "block" not in encoded.columns:
        encoded = encoded.withColumn("block", F.lit(0))
    # few blocks and grid points still fill many cores: a block's ks are cut into stretches
    cuts = -(-2 * spark.sparkContext.defaultParallelism // (len(blocks) * len(central)))
    stretches = {b: [list(map(int, own)) for own in np.array_split(sorted(ks[b]), min(cuts, len(ks[b])))] for b in blocks}
    units, work = -(-2 * spark.sparkContext.defaultParallelism // len(blocks)), {}
    for b in blocks:
        for i, (g, own) in enumerate((g, own) for g in central for own in stretches[b]):
            work.setdefault((b, i % units), []).append((g, own))
    # a unit is named by a number that falls to a partition of its own, so none waits for another's
    names = [r.name for r in spark.range(64 * len(work)).groupBy(F.pmod(F.hash("id"), F.lit(len(work)))).agg(F.min("id").alias("name")).orderBy("name").collect()]
    names += [-1 - i for i in range(len(work) - len(names))]
    shared = spark.sparkContext.broadcast({name: (b, own) for name, ((b, _), own) in zip(names, work.items())})

    def run(table: pa.Table) -> pa.Table:
        block, units = shared.value[table["unit"][0].as_py()]
        words, rows, kept = _words_of(table.sort_by("record_id")["words"]), [], {}
        for g, own in units:
            for k, value, n_ref in central_kernel.block_purities(words, length, own, central[g], block, kept):
                rows.append((g, block, k, round(value, 9), n_ref, 2 * k * length * 4, len(words) * k * central[g].local_iters, 0.0))
        return pa.table([pa.array(v, t) for v, t in zip(zip(*rows), CURVE_TYPES)], names=[c.split()[0] for c in CURVE.split(", ")])

    table = spark.createDataFrame([(b, name) for name, (b, _) in shared.value.items()], "block int, unit long")
    dealt = encoded.select(F.col("block").cast("int").alias("block"), "record_id", "words").join(F.broadcast(table), "block")
    found = dealt.select("unit", "record_id", "words").repartition(len(work), "unit").groupBy("unit").applyInArrow(run, CURVE).collect()  # a row a grid point, block and k
    shared.unpersist()
    return spark.createDataFrame(found, CURVE)


CURVE_TYPES = (pa.int32(), pa.int32(), pa.int32(), pa.float64(), pa.int64(), pa.int64(), pa.int64(), pa.float64())


def estimate(curve: DataFrame, grid: dict[int, FedConfig], n_ks: int, eps_ldp: float = NO_NOISE) -> DataFrame:
    """grid_id, k_star (added over blocks), purity, plateau_width, k_at_edge, n_blocks and the privacy ledger of each grid point."""
    tol = max(c.purity.tie_tol for c in grid.values())
    ledger = curve.sparkSession.createDataFrame(
        [(g, c.rounds, exposures(c, n_ks), float(eps_ldp), float(c.seed_eps), float(c.eps_fed), c.delta, c.purity.dummy_flip_p, c.client_fraction) for g, c in grid.items()],
        "grid_id int, rounds int, exposures int, eps_ldp double, eps_seed double, eps_fed double, delta double, dummy_flip_p double, client_fraction double",
    )
    weights = curve.groupBy("grid_id", "block").agg(F.max("n_ref").alias("n_ref"), F.max("sigma").alias("sigma"))
    chosen = choose_k(curve, tol, ("grid_id", "block")).join(weights, ["grid_id", "block"])
    total = chosen.groupBy("grid_id").agg(
        F.sum("k_star").cast("int").alias("k_star"), F.round(F.sum(F.col("purity") * F.col("n_ref")) / F.sum("n_ref"), 9).alias("purity"),
        F.max("plateau_width").alias("plateau_width"), F.max("k_at_edge").alias("k_at_edge"), F.count(F.lit(1)).alias("n_blocks"), F.max("sigma").alias("sigma"),
    )
    return total.join(ledger, "grid_id")


def estimate_cardinality_federated(encoded: DataFrame, ks, config: FedConfig, length: int = 500) -> DataFrame:
    return estimate(purity_curve(encoded, ks, {0: config}, length), {0: config}, _many(ks))


def estimate_cardinality_central(encoded: DataFrame, ks, config: FedConfig, length: int = 500) -> DataFrame:
    return estimate(central_curve(encoded, ks, {0: config}, length), {0: config}, _many(ks))


def _many(ks) -> int:
    return max(map(len, ks.values())) if isinstance(ks, dict) else len(ks)


def k_bounds(encoded: DataFrame) -> dict[int, tuple[int, int]]:
    """By block, the most distinct filters of a client, and those of all: what the data allow where a client holds a person once."""
    if "block" not in encoded.columns:
        encoded = encoded.withColumn("block", F.lit(0))
    own = encoded.groupBy("block", "client_id").agg(F.count_distinct("words").alias("n")).groupBy("block").agg(F.max("n").alias("low"))
    every = encoded.groupBy("block").agg(F.count_distinct("words").alias("high"))
    return {r.block: (r.low, r.high) for r in own.join(every, "block").collect()}  # a row a block


def searched_curve(curve, encoded: DataFrame, bounds: dict[int, tuple[int, int]], grid: dict[int, FedConfig], length: int = 500) -> DataFrame:
    """A stride over each block's range for all grid points, then every k around each point's best; ``curve`` is :func:`purity_curve` or :func:`central_curve`."""
    stride = {b: max(1, round((high - low) ** 0.5)) for b, (low, high) in bounds.items()}
    coarse = {b: sorted({*range(low, high + 1, stride[b]), high}) for b, (low, high) in bounds.items()}
    out = curve(encoded, coarse, grid, length)
    best: dict[int, list[tuple[int, int]]] = {}
    for r in choose_k(out, max(c.purity.tie_tol for c in grid.values()), ("grid_id", "block")).collect():
        best.setdefault(r.grid_id, []).append((r.block, r.k_star))
    alike: dict[tuple, list[int]] = {}
    for g, own in best.items():
        alike.setdefault(tuple(sorted(own)), []).append(g)
    for own, points in alike.items():
        around = {b: sorted(set(range(max(bounds[b][0], k - stride[b] + 1), min(bounds[b][1], k + stride[b] - 1) + 1)) - set(coarse[b])) for b, k in own}
        around = {b: ks for b, ks in around.items() if ks}
        if around:
            out = out.union(curve(encoded, around, {g: grid[g] for g in points}, length))
    return out


def estimate_coarse_fine(encoded: DataFrame, config: FedConfig, low: int | None = None, high: int | None = None, length: int = 500, curve=purity_curve) -> DataFrame:
    """A stride over each block's range of k, then every k around the best: about the root of the work. The range comes from the data unless given."""
    bounds = {b: (low or a, high or z) for b, (a, z) in k_bounds(encoded).items()}
    found = searched_curve(curve, encoded, bounds, {0: config}, length).cache()
    return estimate(found, {0: config}, found.groupBy("block").count().agg(F.max("count")).first()[0])


def near_pairs(encoded: DataFrame, radius: int, length: int, seed: str = "block") -> DataFrame:
    """All pairs of filters within ``radius`` bits, and no others: (a, b, apart).

    Equal filters are one node first, so a hot group of copies makes no pairs. Within a
    small radius pairs meet in segments of their bits; beyond ``NARROW`` too many
    strangers share a segment, and all pairs are passed through exact bounds instead.
    """
    nodes = encoded.groupBy("words").agg(F.min("record_id").alias("node"))
    return _pairs_by_segments(nodes, radius, length, seed) if radius <= NARROW else _pairs_by_bounds(stored(nodes, "nodes"), radius, length)


def _words_of(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """A column of packed rows as a matrix."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return column.flatten().to_numpy().reshape(len(column), -1)


def _lists_of(words: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.arange(len(words) + 1, dtype=np.int32) * words.shape[1]), pa.array(words.ravel()))


def _bounds_of(nodes: DataFrame, length: int, axes: int, cells: int = near.CELLS):
    """Bounds fitted on a sample of ``SAMPLE`` of at least two nodes (64 for each of more cells), and the cells of words by them."""
    many = SAMPLE if cells <= near.CELLS else max(SAMPLE, 64 * cells)
    sample = _words_of(nodes.orderBy(F.xxhash64("node"), "node").limit(many).select("words").toArrow()["words"])
    shared = nodes.sparkSession.sparkContext.broadcast(near.fitted(sample, length, axes, cells))

    def placed(words: pa.Array) -> pa.Array:
        return pa.array(near.Bounds(*shared.value).cells(_words_of(words)).astype(np.int32))

    return shared, arrow(placed, "int")


def _pairs_by_bounds(nodes: DataFrame, radius: int, length: int, axes: int = near.AXES) -> DataFrame:
    """Pairs of ``nodes(words, node)`` that the bounds of ``operators/near.py`` leave, compared bit by bit.

    Nodes may have a ``reach int`` that widens the radius of their pairs. The nodes are
    dealt to groups of whole cells, a cell too large for a group by hash to several, and
    each pair of groups is one task's work, so two cells meet once and no task grows
    with the table or with a crowd of like filters. A sample of nodes makes the
    bounds sharp; it cannot change the result.
    """
    spark, n = nodes.sparkSession, nodes.count()
    if n < 2:
        return spark.createDataFrame([], PAIRS)
    groups = max(-(-n // GROUP), 1 if n <= SAMPLE else 6)
    shared, placed = _bounds_of(nodes, length, axes, min(near.FINE, max(near.CELLS, n // near.CELL)))
    if "reach" not in nodes.columns:
        nodes = nodes.withColumn("reach", F.lit(0))

    def compare(table: pa.Table) -> pa.Table:
        node, cell, reach, own, i, j = (table[c].to_numpy() for c in ("node", "cell", "reach", "own", "i", "j"))
        words, bounds = _words_of(table["words"]), near.Bounds(*shared.value)
        mine = [own == group for group in sorted({i[0], j[0]})]
        sides = [near.Side(node[m], words[m], cell[m], bounds, reach[m], np.unique(cell[other])) for m, other in zip(mine, mine[::-1])]
        a, b, apart = near.within(sides[0], sides[-1], radius) if mine[0].any() and mine[-1].any() else near.NONE
        return pa.table({"a": a, "b": b, "apart": apart.astype(np.int32)})

    dealt = stored(nodes.select("node", "words", "reach", placed("words").alias("cell")), "cells")
    counts = {r.cell: r["count"] for r in dealt.groupBy("cell").count().orderBy("cell").collect()}  # a row a cell
    begin, parts, groups = near.groups_of(counts, -(-n // groups))

    def grouped(cell: pa.Array, key: pa.Array) -> pa.Array:
        cell = cell.to_numpy()
        return pa.array((begin[cell] + key.to_numpy() % parts[cell]).astype(np.int32))

    dealt = dealt.select("*", arrow(grouped, "int")("cell", F.xxhash64("node")).alias("own"))
    other = F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("other")
    both = dealt.select("*", other).select("node", "words", "reach", "cell", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))
    return both.repartition(groups * (groups + 1) // 2, "i", "j").groupBy("i", "j").applyInArrow(compare, PAIRS)


def _crowds(nodes: DataFrame, radius: int, length: int) -> DataFrame:
    """``nodes(words, node)`` with ``crowd``, ``kin``, ``middle`` and ``reach`` of :func:`near.crowds`, stored.

    Like filters mostly share a cell; a cell with more than ``GROUP`` filters is cut by
    its most even bits. What lies apart is linked later, so neither changes a component.
    """
    if nodes.count() < 2:
        return nodes.select("*", F.col("node").alias("crowd"), F.col("node").alias("kin"), F.col("words").alias("middle"), F.lit(0).alias("reach"))
    shared, placed = _bounds_of(nodes, length, near.AXES)
    dealt = stored(nodes.select("node", "words", placed("words").alias("cell")), "cells")
    even = np.abs(shared.value[3] - 0.5).argsort(axis=1, kind="stable")
    cuts = {r.cell: even[r.cell][: int(r["count"] // GROUP).bit_length()].tolist() for r in dealt.groupBy("cell").count().collect()}  # a row a cell

    def sliced(words: pa.Array, cell: pa.Array) -> pa.Array:
        x, cells, out = _words_of(words), cell.to_numpy(), np.zeros(len(cell), np.int32)
        for c in np.unique(cells).tolist():
            mine = cells == c
            for i, bit in enumerate(cuts[c]):
                out[mine] |= (((x[mine, bit // 64] >> (bit % 64)) & 1) << i).astype(np.int32)
        return pa.array(out)

    def gather(table: pa.Table) -> pa.Table:
        crowd, kin, middle, reach = near.crowds(table["node"].to_numpy(), _words_of(table["words"]), length, radius)
        return pa.table({"node": table["node"], "words": table["words"], "crowd": crowd, "kin": kin, "middle": _lists_of(middle), "reach": reach.astype(np.int32)})

    cut = dealt.select("node", "words", "cell", arrow(sliced, "int")("words", "cell").alias("slice"))
    out = stored(cut.groupBy("cell", "slice").applyInArrow(gather, CROWDS), "crowds")
    forget(dealt)
    return out


def _crowd_links(found: DataFrame, radius: int, length: int) -> DataFrame:
    """Links (a, b) of crowds: those gathered together, and all that hold filters within ``radius`` of each other.

    Filters of two crowds are at least as far apart as the middles less both reaches, so
    only crowds whose middles are near enough have their filters compared, and of
    these only filters near the other middle.
    """

    def apart_of(x: pa.Array, y: pa.Array) -> pa.Array:
        return pa.array(np.bitwise_count((_words_of(x) ^ _words_of(y)).view(np.uint64)).sum(1).astype(np.int32))  # of signed numbers it would count the absolute value's bits

    apart = arrow(apart_of, "int")
    middles = found.filter("node = crowd").select("node", F.col("middle").alias("words"), "reach")
    near_by = _pairs_by_bounds(middles, radius, length, near.MIDDLE_AXES).select("a", "b")
    other = middles.select(F.col("node").alias("b"), F.col("words").alias("other"), "reach")
    left, right = found.select(F.col("crowd").alias("a"), F.col("words").alias("x")), found.select(F.col("crowd").alias("b"), F.col("words").alias("y"))
    reached = near_by.join(other, "b").join(left, "a").filter(apart("x", "other") <= F.lit(radius) + F.col("reach"))
    met = reached.select("a", "b", "x").join(right, "b").filter(apart("x", "y") <= radius).select("a", "b")
    return met.union(found.filter("crowd <> kin").select("crowd", "kin"))


def _pairs_by_segments(nodes: DataFrame, radius: int, length: int, seed: str) -> DataFrame:
    """Pairs of ``nodes(words, node)`` that meet in a segment.

    The bits are dealt to ``radius // 2 + 1`` segments. Filters that differ by at
    least two bits in every segment are more than ``radius`` apart, so a pair
    within it meets where one side's segment is the other's with at most one bit
    turned; of more segments than ``radius``, one is the same on both sides.
    """
    segments = np.array_split(kernels.rng_of(seed).permutation(length), max(radius // 2 + 1, -(-length // 62)))  # a segment fits a long

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            x = unpacked_matrix(pdf.words, length).astype(np.int64)
            values = np.stack([(x[:, part] << np.arange(len(part))).sum(1) for part in segments], 1)
            yield pd.DataFrame({"node": np.repeat(pdf.node.to_numpy(), len(segments)), "segment": np.tile(np.arange(len(segments)), len(pdf)), "value": values.ravel()})

    spread = nodes.mapInPandas(cut, "node long, segment int, value long")
    most = max(map(len, segments)) if len(segments) <= radius else 0
    turned = F.array(F.lit(0).cast("long"), *[F.lit(1 << b).cast("long") for b in range(most)])
    probes = spread.select(F.col("node").alias("a"), "segment", F.explode(F.transform(turned, lambda m: F.col("value").bitwiseXOR(m))).alias("value"))
    met = probes.join(spread.withColumnRenamed("node", "b"), ["segment", "value"]).filter("a < b").select("a", "b").distinct()
    left, right = nodes.select(F.col("node").alias("a"), F.col("words").alias("x")), nodes.select(F.col("node").alias("b"), F.col("words").alias("y"))
    return met.join(left, "a").join(right, "b").select("a", "b", hamming_words(F.col("x"), F.col("y")).alias("apart")).filter(F.col("apart") <= radius)


def count_components(encoded: DataFrame, radius: int, length: int = 500) -> DataFrame:
    """Entities as connected components of filters within a radius: n_filters, n_components.

    Beyond ``NARROW`` links between crowds of like filters are enough to count, and few
    pairs of filters are compared.
    """
    nodes = stored(encoded.groupBy("words").agg(F.min("record_id").alias("node")), "nodes")
    if radius <= NARROW:
        units, links = nodes, _pairs_by_segments(nodes, radius, length, "block").select("a", "b")
    else:
        found = _crowds(nodes, radius, length)
        units, links = found.filter("node = crowd"), _crowd_links(found, radius, length)
    linked = connected_components(links)
    return nodes.agg(F.count(F.lit(1)).alias("n_filters")).crossJoin(units.agg(F.count(F.lit(1)).alias("n_units"))).crossJoin(
        linked.agg(F.count(F.lit(1)).alias("n_linked"), F.count_distinct("component").alias("n_linked_components"))
    ).select("n_filters", (F.col("n_units") - F.col("n_linked") + F.col("n_linked_components")).alias("n_components"))


def estimate_cardinality_blocked(encoded: DataFrame, radius: int, config: FedConfig, length: int = 500) -> DataFrame:
    """Sum of local estimates over blocks: components of near filters, each scored by purity over every k up to its distinct filters.

    Filters of different clients meet here, as in the central baseline, so this
    is for perturbed filters only. Work grows with the records, not with
    records times entities. An entity that falls into two blocks counts twice.
    """
    nodes = encoded.groupBy("words").agg(F.min("record_id").alias("node"), F.count(F.lit(1)).alias("n"))
    found = connected_components(near_pairs(encoded, radius, length).select("a", "b"))
    linked = nodes.join(found, "node")
    named = encoded.join(linked.select("words", "component"), "words").select(F.col("component").alias("block"), "record_id", "words")
    # a block of one filter and its copies is one entity whatever its purity: only one k is tried
    alone = nodes.join(found, "node", "left_anti").select(F.col("node").alias("block"), "n", F.lit(1).alias("k_star"))

    def local(pdf: pd.DataFrame) -> pd.DataFrame:
        x = unpacked_matrix(pdf.sort_values("record_id").words, length).astype(np.float32)
        purity = replace(config.purity, count_scope="records")
        refs, dummies, owner = kernels.dummies_of(x, purity.dummy_flip_p, purity, config.seed, int(pdf.block.iloc[0]))
        fit, best, k_star = np.concatenate((x, dummies)), -1.0, 1
        order = kernels.farthest_first(x, len(x))  # stops at the distinct filters
        for k in range(1, len(order) + 1):
            c, _, _ = kernels.lloyd(fit, x[order[:k]], 5)
            _, value = kernels.purity(x, refs, dummies, owner, c, purity)
            if value > best + purity.tie_tol:
                best, k_star = value, k
        return pd.DataFrame({"block": [pdf.block.iloc[0]], "n": [len(pdf)], "k_star": [k_star]})

    blocks = named.groupBy("block").applyInPandas(local, "block long, n long, k_star int").unionAll(alone)
    return blocks.agg(F.sum("k_star").alias("k_star"), F.count(F.lit(1)).alias("n_blocks"), F.max("n").alias("largest_block"))
