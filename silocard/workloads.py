"""The experiments, re-expressed on the given tables: estimates over the parameter grids, beside the truth.

The registry runs w1 to w5 on 24 people over the full lists, with the range of k
taken from the data. Nothing here is tuned to the truth; the truth is only a
column of the result.
"""

from __future__ import annotations

import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from silocard.baselines import windows_of_good
from silocard.config import EncoderConfig, FedConfig, LdpConfig, PurityConfig
from silocard.functions.distance import calibrated_flip_p
from silocard.functions.encode import bloom_encode_each, pack_bits
from silocard.functions.privacy import composition, ldp_flip_p, privatize
from silocard.operators import estimate as E
from silocard.operators import kernels
from silocard.plans.checks import cost_model
from silocard.plans.materialize import stored
from silocard.sources.fixtures import EXPERIMENT_PEOPLE, corrupt, roster
from silocard.sources.tables import load_table

#: The parameter lists of the experiments.
EPS = (1.0, 2.0, 3.0, 4.0, 5.0, 10.0, 1000.0)
FLIPS = tuple(round(0.02 * i, 2) for i in range(17))
FRACTIONS = tuple(round(0.1 * i, 1) for i in range(1, 11))
#: The ks of single estimates on 24 people.
SMALL_KS = tuple(range(16, 37, 2))
#: Rounds of the experiments.
ROUNDS = 3
RESULT = "fixture string, method string, client_fraction double, flip_p double, eps_ldp double, eps_fed double, k_star int, truth long, purity double, plateau_width long, k_at_edge boolean"


def encoded_set(spark: SparkSession, d: str, people: int | None, spoilt: bool, eps_ldp: float) -> DataFrame:
    r = roster(spark, d, people, one_per_client=True)
    return stored(privatize(corrupt(r) if spoilt else r, EncoderConfig(), LdpConfig(eps_ldp)), "encoded")


def measured(spark: SparkSession, d: str, people: int, spoilt: bool, ks, points: list[tuple[str, float, float, float, float]], **fed) -> DataFrame:
    """Estimates of points (method, fraction, flip, eps_ldp, eps_fed): all points with the same local budget share one encoded set and one job a round.

    ``ks`` None: from the data, by the coarse and fine search.
    """
    truth = roster(spark, d, people).agg(F.count_distinct("entity_id")).first()[0]
    rows = []
    for eps in sorted({p[3] for p in points}):
        encoded = encoded_set(spark, d, people, spoilt, eps)
        for method in ("federated", "central"):
            own = [p for p in points if p[3] == eps and p[0] == method]
            if not own:
                continue
            grid = {i: FedConfig(client_fraction=p[1], eps_fed=p[4], purity=PurityConfig(dummy_flip_p=p[2]), **{"rounds": ROUNDS, **fed}) for i, p in enumerate(own)}
            of = E.purity_curve if method == "federated" else E.central_curve
            curve = E.searched_curve(of, encoded, E.k_bounds(encoded), grid) if ks is None else of(encoded, list(ks), grid)
            for r in E.estimate(curve, grid, curve.select("k").distinct().count(), eps).collect():
                p = own[r.grid_id]
                rows.append(("corrupted" if spoilt else "clean", method, p[1], p[2], eps, p[4], r.k_star, truth, r.purity, r.plateau_width, r.k_at_edge))
    return spark.createDataFrame(rows, RESULT)


def both(spark, d, people, ks, points, **fed) -> DataFrame:
    return measured(spark, d, people, False, ks, points, **fed).union(measured(spark, d, people, True, ks, points, **fed))


def flip_by_fraction(spark, d, people=24, ks=None, flips=FLIPS, fractions=FRACTIONS) -> DataFrame:
    """No noise: dummy flip probability by client fraction, and the central baseline."""
    points = [("federated", f, p, 1000.0, 1000.0) for f, p in itertools.product(fractions, flips)] + [("central", 1.0, p, 1000.0, 1000.0) for p in flips]
    return both(spark, d, people, ks, points)


def flip_by_eps_ldp(spark, d, people=24, ks=None, flips=FLIPS, budgets=EPS, fractions=(0.1, 0.5)) -> DataFrame:
    points = [(m, f, p, e, 1000.0) for (m, f), p, e in itertools.product([("central", 1.0), *(("federated", f) for f in fractions)], flips, budgets)]
    return both(spark, d, people, ks, points)


def fraction_by_eps_ldp(spark, d, people=24, ks=None, fractions=FRACTIONS, budgets=EPS, flip_clean=0.04, flip_spoilt=0.06) -> DataFrame:
    def points(p):
        return [("federated", f, p, e, 1000.0) for f, e in itertools.product(fractions, budgets)]

    return measured(spark, d, people, False, ks, points(flip_clean)).union(measured(spark, d, people, True, ks, points(flip_spoilt)))


def fraction_by_eps_fed(spark, d, people=24, ks=None, fractions=FRACTIONS, budgets=EPS, flip_clean=0.04, flip_spoilt=0.08) -> DataFrame:
    def points(p):
        return [("federated", f, p, 1000.0, e) for f, e in itertools.product(fractions, budgets)]

    return measured(spark, d, people, False, ks, points(flip_clean)).union(measured(spark, d, people, True, ks, points(flip_spoilt)))


def flip_by_eps_fed(spark, d, people=24, ks=None, flips=FLIPS, budgets=EPS, locals_=(10.0, 4.0)) -> DataFrame:
    points = [("federated", 0.1, p, e, f) for p, e, f in itertools.product(flips, locals_, budgets)] + [("central", 1.0, p, 1000.0, f) for p, f in itertools.product(flips, budgets)]
    return both(spark, d, people, ks, points)


def ablation(spark, d, people=24, ks=SMALL_KS) -> DataFrame:
    """The literal variant and the resolutions of what is left open, one change at a time."""
    e = encoded_set(spark, d, people, False, 4.0)
    variants = {
        "default": FedConfig(), "literal": FedConfig(seeding="kmeanspp", init_mode="mean_unaligned", agg_mode="unweighted", purity=PurityConfig(client_form="sum")),
        "farthest_first": FedConfig(seeding="farthest_first"), "kmeanspp": FedConfig(seeding="kmeanspp"), "matched": FedConfig(init_mode="mean_matched"), "unweighted": FedConfig(agg_mode="unweighted"),
        "nonempty": FedConfig(agg_mode="unweighted_nonempty"), "median": FedConfig(agg_mode="median"), "no_realloc": FedConfig(realloc_mode="none"),
        "dummies_out": FedConfig(purity=PurityConfig(dummies_in_fit=False)), "records": FedConfig(purity=PurityConfig(count_scope="records")),
        "dummies_only": FedConfig(purity=PurityConfig(count_scope="dummies_only")), "trimmed": FedConfig(agg_mode="trimmed"), "clipped_moves": FedConfig(update_kind="delta", clip_norm=5.0),
        "worst_inertia": FedConfig(realloc_mode="split_worst_inertia"), "rounds_1": FedConfig(rounds=1), "rounds_10": FedConfig(rounds=10), "passes_1": FedConfig(local_iters=1), "passes_10": FedConfig(local_iters=10),
        "refs_5": FedConfig(purity=PurityConfig(ref_ratio=0.05)), "refs_30": FedConfig(purity=PurityConfig(ref_ratio=0.3)), "ties_1": FedConfig(purity=PurityConfig(tie_tol=0.01)),
        "drawn_score": FedConfig(client_fraction=0.5, score_clients="drawn"), "bare_seeds": FedConfig(seed_eps=1000.0),
        "calibrated": FedConfig(purity=PurityConfig(dummy_flip_p=calibrated_flip_p(ldp_flip_p(4.0), 0.01))),
    }
    names, grid = list(variants), dict(enumerate(variants.values()))
    found = E.estimate(E.purity_curve(e, list(ks), grid), grid, len(ks)).select("grid_id", "k_star", F.round("purity", 6).alias("purity"), "plateau_width", "k_at_edge")
    return found.join(spark.createDataFrame(list(enumerate(names)), "grid_id int, variant string"), "grid_id").drop("grid_id")


def encoder_ablation(spark, d, people=24, ks=SMALL_KS) -> DataFrame:
    """Length of the filters, hashes and q varied, and one filter an attribute instead of one a record."""
    r = roster(spark, d, people, one_per_client=True)
    variants = {
        "default": EncoderConfig(), "length_250": EncoderConfig(length=250), "length_1000": EncoderConfig(length=1000), "hashes_5": EncoderConfig(num_hashes=5),
        "hashes_30": EncoderConfig(num_hashes=30), "trigrams": EncoderConfig(q=3),
    }
    sets = {name: (privatize(r, c, LdpConfig(4.0)), c.length) for name, c in variants.items()}
    each = EncoderConfig(length=100, num_hashes=4)
    length = 100 * (len(each.strings) + len(each.categories))
    sets["by_attribute"] = bloom_encode_each(r, each).select("client_id", "record_id", pack_bits(F.col("positions"), length).alias("words")), length
    out = None
    for name, (e, length) in sets.items():
        row = E.estimate_cardinality_federated(stored(e, "encoded"), list(ks), FedConfig(), length).select(F.lit(name).alias("variant"), "k_star", F.round("purity", 6).alias("purity"), "plateau_width", "k_at_edge")
        out = row if out is None else out.union(row)
    return out


def flip_count(spark, d) -> DataFrame:
    """Expected and observed flipped bits of 500 at a local budget of 3."""
    from silocard.functions.privacy import flip_mask

    p = ldp_flip_p(3.0)
    r = roster(spark, d, None).select(F.size(flip_mask(p, 500, "ldp", F.col("record_id"))).alias("f"))
    return r.agg(F.round(F.avg("f"), 4).alias("observed")).withColumn("expected", F.lit(round(composition(3.0, 500, 1)["expected_flips"], 4)))


def with_error(result: DataFrame) -> DataFrame:
    """Signed, absolute and relative error of each estimate."""
    gap = F.col("k_star") - F.col("truth")
    return result.withColumn("error", gap).withColumn("abs_error", F.abs(gap)).withColumn("rel_error", F.round(F.abs(gap) / F.col("truth"), 6))


def gap_to_central(result: DataFrame) -> DataFrame:
    """How far each federated estimate lies from the central one of the same point."""
    central = result.filter("method = 'central'").select("fixture", "flip_p", "eps_ldp", "eps_fed", F.col("k_star").alias("central"))
    return result.filter("method = 'federated'").join(central, ["fixture", "flip_p", "eps_ldp", "eps_fed"]).withColumn("gap", F.col("k_star") - F.col("central"))


def blocked_set(spark, d, eps_ldp: float = 1000.0, spoilt: bool = False) -> DataFrame:
    """Filters of every person and client of the whole table, with a public block that records of a person share: the suburb."""
    r = roster(spark, d, one_per_client=True)
    r = corrupt(r) if spoilt else r
    blocks = r.select("record_id", F.pmod(F.xxhash64("suburb"), F.lit((1 << 31) - 1)).cast("int").alias("block"))
    return stored(privatize(r, EncoderConfig(), LdpConfig(eps_ldp)).join(blocks, "record_id"), "encoded")


def whole(spark, d, method: str, config: FedConfig, eps_ldp: float = 1000.0, spoilt: bool = False) -> DataFrame:
    """The estimate over all people, each block by itself and k from the data, beside the truth."""
    truth = roster(spark, d).agg(F.count_distinct("entity_id").alias("truth"))
    curve = E.purity_curve if method == "federated" else E.central_curve
    return E.estimate_coarse_fine(blocked_set(spark, d, eps_ldp, spoilt), config, curve=curve).drop("grid_id").crossJoin(truth)


def at_full_size(spark, d, method: str, fraction: float, ks=None, flip: float = 0.04, eps_ldp: float = 1000.0, spoilt: bool = False) -> DataFrame:
    """One point of the experiments: 360 people in one block."""
    return measured(spark, d, EXPERIMENT_PEOPLE, spoilt, ks, [(method, fraction, flip, eps_ldp, 1000.0)])


def seed_spread(spark, d, people=24, seeds=(1, 2, 3, 4, 5)) -> DataFrame:
    """Least, median and largest estimate, and their deviation, over seeds: corrupted, all clients and one in ten."""
    e = encoded_set(spark, d, people, True, 1000.0)
    points = list(itertools.product((0.1, 1.0), seeds))
    grid = {i: FedConfig(client_fraction=f, seed=s, purity=PurityConfig(dummy_flip_p=0.06)) for i, (f, s) in enumerate(points)}
    found = E.estimate(E.searched_curve(E.purity_curve, e, E.k_bounds(e), grid), grid, 1)
    by = found.groupBy("client_fraction").agg(F.min("k_star").alias("low"), F.median("k_star").alias("median"), F.max("k_star").alias("high"), F.round(F.stddev_pop("k_star"), 4).alias("deviation"), F.count(F.lit(1)).alias("seeds"))
    return by.withColumn("truth", F.lit(people))


def start_variants(spark, d, people=EXPERIMENT_PEOPLE, spoilt: bool = False, eps_fed: float = 1000.0, ks=None) -> DataFrame:
    """The literal start, the matched one and the pooled one with and without the seeds' response, side by side."""
    e = encoded_set(spark, d, people, spoilt, 1000.0)
    variants = {
        "literal": FedConfig(rounds=3, seeding="kmeanspp", init_mode="mean_unaligned", agg_mode="unweighted", seed_eps=1000.0, eps_fed=eps_fed), "matched": FedConfig(rounds=3, init_mode="mean_matched", eps_fed=eps_fed),
        "pooled": FedConfig(rounds=3, eps_fed=eps_fed), "pooled_bare": FedConfig(rounds=3, seed_eps=1000.0, eps_fed=eps_fed),
    }
    names, grid = list(variants), dict(enumerate(variants.values()))
    curve = E.searched_curve(E.purity_curve, e, E.k_bounds(e), grid) if ks is None else E.purity_curve(e, list(ks), grid)
    found = E.estimate(curve, grid, 1).select("grid_id", "k_star", "purity", "plateau_width", "k_at_edge")
    return found.join(spark.createDataFrame(list(enumerate(names)), "grid_id int, variant string"), "grid_id").drop("grid_id").crossJoin(roster(spark, d, people).agg(F.count_distinct("entity_id").alias("truth")))


def cost_check(spark, d, people=24, ks=SMALL_KS) -> DataFrame:
    """Distances and bytes of a sweep as the cost model foretells them and as the run counts them."""
    e = encoded_set(spark, d, people, False, 1000.0).cache()
    config, n, clients = FedConfig(rounds=2), e.count(), e.select("client_id").distinct().count()
    told = [cost_model(n, k, config.local_iters, config.rounds, 1, 500, clients) for k in ks]
    run = E.purity_curve(e, list(ks), {0: config}).agg(F.sum("distances").alias("distances"), F.sum("exchanged").alias("exchanged"))
    return run.withColumn("foretold_distances", F.lit(sum(t["distances"] for t in told))).withColumn("foretold_exchange", F.lit(sum(2 * t["bytes_down"] for t in told)))


def good_flips(spark, d, people=24, flips=FLIPS, fractions=(0.1, 1.0), tolerance: float = 0.1) -> DataFrame:
    """Stretches of the dummy flip probability along which each method stays near the truth, and how far the federated estimates lie from the central ones there."""
    points = [("federated", f, p, 1000.0, 1000.0) for f, p in itertools.product(fractions, flips)] + [("central", 1.0, p, 1000.0, 1000.0) for p in flips]
    result = with_error(both(spark, d, people, None, points)).cache()
    keys = ["fixture", "method", "client_fraction"]
    curve = result.select(*keys, F.col("flip_p").alias("p"), F.col("rel_error").alias("error"))
    gaps = gap_to_central(result).groupBy("fixture", "method", "client_fraction").agg(F.round(F.avg(F.abs("gap")), 4).alias("mean_gap"))
    return windows_of_good(curve, tolerance, keys).join(gaps, keys, "left")


def catalogue(spark, d) -> DataFrame:
    """Distinct product names over ten silos of the part table: the whole method on another table."""
    config = EncoderConfig(strings=("name",), categories=(), num_hashes=8)
    parts = load_table(spark, d, "part").select((F.col("p_partkey") % 10).cast("int").alias("client_id"), F.col("p_partkey").alias("record_id"), F.col("p_name").alias("name"))
    once = parts.groupBy("client_id", "name").agg(F.min("record_id").alias("record_id"))
    encoded = stored(privatize(once, config, LdpConfig(1000.0)), "encoded")
    truth = parts.agg(F.count_distinct("name").alias("truth"))
    return E.estimate_coarse_fine(encoded, FedConfig(rounds=2)).select("k_star", "purity", "plateau_width", "k_at_edge").crossJoin(truth)


def vectors(spark, d, k: int = 10, length: int = 64, rounds: int = 3) -> DataFrame:
    """The federated K-means core on real vectors of ten clients: inertia a round, which never rises."""
    table = load_table(spark, d, "embeddings").select((F.col("vec_id") % 10).cast("int").alias("client_id"), "vec_id", "embedding").cache()
    seeds = np.array([r.embedding for r in table.orderBy("vec_id").limit(k).collect()], np.float32)  # k rows
    rows, c = [], seeds
    for r in range(rounds):
        sent = spark.sparkContext.broadcast(c)

        def local(pdf):
            x = np.stack(pdf.embedding.to_numpy()).astype(np.float32)
            mine, size, cost = kernels.lloyd(x, sent.value, 1)
            return pd.DataFrame({"vecs": [mine.tobytes()], "sizes": [size.astype(np.int64).tobytes()], "cost": [float(cost.sum())]})

        got = table.groupBy("client_id").applyInPandas(local, "vecs binary, sizes binary, cost double").collect()
        c, _ = kernels.aggregate([np.frombuffer(g.vecs, np.float32).reshape(k, length) for g in got], [np.frombuffer(g.sizes, np.int64) for g in got], c, "count_weighted")
        c = c.astype(np.float32)
        rows.append((r, round(sum(g.cost for g in got), 4)))
    table.unpersist()
    return spark.createDataFrame(rows, "round int, inertia double")


QUERIES = {
    "estimate_federated": lambda s, d: whole(s, d, "federated", FedConfig(client_fraction=0.5, rounds=3)),
    "estimate_central": lambda s, d: whole(s, d, "central", FedConfig()),
    "estimate_corrupted": lambda s, d: whole(s, d, "federated", FedConfig(rounds=3, purity=PurityConfig(dummy_flip_p=0.06)), spoilt=True),
    "estimate_blocked": lambda s, d: E.estimate_cardinality_blocked(encoded_set(s, d, None, False, 1000.0), 45, FedConfig()),
    "count_components": lambda s, d: E.count_components(encoded_set(s, d, None, False, 4.0), 60),
    "purity_curve": lambda s, d: E.purity_curve(blocked_set(s, d), list(range(2, 31, 4)), {0: FedConfig(rounds=2)}).select("block", "k", "purity", "n_ref"),
    "estimate_federated_360": lambda s, d: at_full_size(s, d, "federated", 0.5),
    "estimate_central_360": lambda s, d: at_full_size(s, d, "central", 1.0),
    "w1_flip_by_fraction": flip_by_fraction,
    "w2_flip_by_eps_ldp": flip_by_eps_ldp,
    "w3_fraction_by_eps_ldp": fraction_by_eps_ldp,
    "w4_fraction_by_eps_fed": fraction_by_eps_fed,
    "w5_flip_by_eps_fed": flip_by_eps_fed,
    "w6_flip_count": flip_count,
    "w12_vectors": vectors,
    "w13_catalogue": catalogue,
    "ablation": ablation,
    "encoder_ablation": encoder_ablation,
    "seed_spread": seed_spread,
    "start_variants": start_variants,
    "good_flips": good_flips,
    "cost_check": cost_check,
}
