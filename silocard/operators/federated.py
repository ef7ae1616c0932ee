"""The federated estimate: rounds of local K-means at the clients, noisy means to the server.

Everything that sees a filter runs inside one client's group; what leaves it is
whitelisted in ``SEEDS``, ``UPDATE`` and ``SCORE``: seeds behind a randomised response
of their own (``seed_eps``), cluster means with noise, sizes and scores. Without a
budget ``eps_fed`` the mean of a cluster of one member is that member, as the
exchange of means has it. A client with more than ``PART`` records is cut into parts
whose sums are added before anything leaves it, so no task holds a client. The
server's state, a centroid matrix a grid point, block and k, lives on the driver
between rounds, and cuts the lineage of each round to one job.

Records may carry a ``block``, something public that all records of a person share:
every block is then clustered by itself, in the same jobs, and the counts add up.
"""

from __future__ import annotations

import math
from collections.abc import Iterable
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from silocard.config import NO_NOISE, FedConfig, no_noise
from silocard.functions.privacy import gaussian_sigma, ldp_flip_p, mean_sensitivity, unpacked_matrix
from silocard.functions.prng import u32_local
from silocard.operators import kernels

#: All that crosses from a client to the server.
SEEDS = "block int, client_id int, part int, bits binary, n int"
UPDATE = "grid_id int, block int, k int, client_id int, n_records long, sizes binary, costs binary, vecs binary"
SCORE = "grid_id int, block int, k int, client_id int, n_ref long, purity double"
SIZES = "grid_id int, block int, k int, client_id int, sizes binary"
#: Most bytes that the server gathers in one job; ks are worked off in chunks below it.
EXCHANGE = 256 << 20
#: Most records of a client in one task, and most seeds that the server pools for a block.
PART, POOL = 20_000, 20_000


def sample_clients(clients: list[int], fraction: float, round_no: int, seed: int) -> list[int]:
    """The clients of a round: those with the least keyed draws, at least one."""
    many = max(1, math.ceil(round(fraction * len(clients), 9)))
    return sorted(sorted(clients, key=lambda c: (u32_local("clients", seed, round_no, c), c))[:many])


def exposures(config: FedConfig, n_ks: int) -> int:
    return config.rounds * (n_ks if config.account_sweep else 1)


def sigma_for(config: FedConfig, length: int, n_records: int, smallest: int, n_ks: int) -> float:
    """Noise scale of a client's means."""
    if no_noise(config.eps_fed):
        return 0.0
    rule = 1 / max(1, n_records) if config.sensitivity_rule == "inverse_size" else mean_sensitivity(length, smallest)
    return gaussian_sigma(exposures(config, n_ks), config.sensitivity if config.sensitivity is not None else rule, config.eps_fed, config.delta)


def _blocks(pdf: pd.DataFrame, length: int) -> dict[int, np.ndarray]:
    """Dense filters of a task by block, in the order of their ids."""
    pdf = pdf.sort_values(["block", "record_id"])
    x = unpacked_matrix(pdf.words, length).astype(np.float32)
    found, first = np.unique(pdf.block.to_numpy(), return_index=True)
    return dict(zip(found.tolist(), np.split(x, first[1:])))


def dealt_of(encoded: DataFrame) -> tuple[DataFrame, dict[int, int]]:
    """The encoded set with ``part`` and ``chunk``, and the number of parts of each client.

    Every record is there once for each chunk of work, so that few clients still
    fill many cores.
    """
    spark = encoded.sparkSession
    if "block" not in encoded.columns:
        encoded = encoded.withColumn("block", F.lit(0))
    counted = encoded.groupBy("client_id").count().orderBy("client_id").collect()  # a row a client
    parts = {r.client_id: -(-r["count"] // PART) for r in counted}
    chunks = max(1, min(8, -(-2 * spark.sparkContext.defaultParallelism // max(1, sum(parts.values())))))
    table = spark.createDataFrame([(c, n) for c, n in parts.items()], "client_id int, parts int")
    part = F.pmod(F.xxhash64("record_id"), F.col("parts")).cast("int").alias("part")
    rows = encoded.join(F.broadcast(table), "client_id") if len(parts) < 1 << 16 else encoded.join(table, "client_id")
    return rows.select("client_id", "record_id", "words", F.col("block").cast("int").alias("block"), part, F.explode(F.sequence(F.lit(0), F.lit(chunks - 1))).alias("chunk")), parts


def client_seeds(dealt: DataFrame, parts: dict[int, int], top: dict[int, int], config: FedConfig, length: int) -> tuple[dict[int, list[np.ndarray]], dict[int, set[int]]]:
    """Seeds by block from every client's parts, at most ``top`` of each, as they reach the server, and who holds the block.

    Seeds are bits turned by a randomised response with the budget ``seed_eps``.
    """
    alone, most, flip = len(parts) == 1, POOL // max(1, sum(parts.values())) + 1, ldp_flip_p(config.seed_eps)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        client, part, rows = int(pdf.client_id.iloc[0]), int(pdf.part.iloc[0]), []
        for b, x in _blocks(pdf, length).items():
            k = min(top.get(b, 0), most)
            if k < 1:
                continue
            if alone and config.seeding == "supported":
                at = kernels.supported(x, k, config.support_bits)
            else:
                at = kernels.seeds(x, k, config.seeding, kernels.rng_of("seeds", config.seed, client, part, b))
            turned = kernels.rng_of("seed-response", config.seed, client, part, b).random((len(at), length)) < flip
            rows.append((b, client, part, np.packbits((x[at] > 0.5) ^ turned, axis=1).tobytes(), len(at)))
        return pd.DataFrame(rows, columns=["block", "client_id", "part", "bits", "n"])

    own: dict[int, list[np.ndarray]] = {}
    holders: dict[int, set[int]] = {}
    for r in dealt.filter("chunk = 0").groupBy("client_id", "part").applyInPandas(run, SEEDS).orderBy("client_id", "part").collect():
        bits = np.frombuffer(r.bits, np.uint8).reshape(r.n, -(-length // 8))
        own.setdefault(r.block, []).append(np.unpackbits(bits, axis=1)[:, :length].astype(np.float32))
        holders.setdefault(r.block, set()).add(r.client_id)
    if config.noise_init and not no_noise(config.eps_fed):  # the literal variant: noise on seeds as on means
        for b, seeds in own.items():
            own[b] = [x + kernels.rng_of("seed-noise", config.seed, b, i).normal(0, sigma_for(config, length, len(x), 1, 1), x.shape).astype(np.float32) for i, x in enumerate(seeds)]
    return own, holders


def _fit_set(x: np.ndarray, where: tuple, config: FedConfig, cache: dict) -> tuple:
    """References and dummies of a client's part and block for one dummy flip probability."""
    p = config.purity
    key = (p.dummy_flip_p, p.ref_ratio, p.dummies_min, p.dummies_max, config.seed, *where)
    if key not in cache:
        refs, dummies, owner = kernels.dummies_of(x, p.dummy_flip_p, p, config.seed, *where)
        cache[key] = refs, dummies, owner, np.concatenate((x, dummies)) if p.dummies_in_fit else x
    return cache[key]


def left_client(mine: np.ndarray, size: np.ndarray, cost: np.ndarray, sent: np.ndarray, n: int, key: tuple, config: FedConfig, n_ks: int) -> tuple:
    """What a client hands on: its means, as a clipped move where that is asked for, with noise."""
    if config.clip_norm is not None or config.update_kind == "delta":
        move = mine - sent
        if config.clip_norm is not None:
            move = move * np.minimum(1, config.clip_norm / np.maximum(np.linalg.norm(move, axis=1, keepdims=True), 1e-12))
        mine = sent + move
    sigma = sigma_for(config, mine.shape[1], n, int(size[size > 0].min(initial=1)), n_ks)
    if sigma:
        mine = mine + kernels.rng_of("noise", config.seed, *key).normal(0, sigma, mine.shape)
    return n, size.astype(np.int64).tobytes(), cost.tobytes(), mine.astype(np.float32).tobytes()


def seeds_key(config: FedConfig) -> tuple:
    """What seeds depend on: grid points that agree in it share them."""
    return config.seeding, config.support_bits, config.init_mode, config.seed, config.seed_eps, config.noise_init and (config.eps_fed, config.rounds, config.sensitivity)


def all_seeds(dealt: DataFrame, parts: dict[int, int], ks: dict[int, list[int]], grid: dict[int, FedConfig], length: int) -> dict[tuple, tuple]:
    """Seeds, holders of blocks and the order of pooled seeds for every kind of seeds in ``grid``, enough for the largest k of each block."""
    out, top = {}, {b: max(of) for b, of in ks.items()}
    for key, config in {seeds_key(c): c for c in grid.values()}.items():
        own, holders = client_seeds(dealt, parts, top, config, length)
        order = {b: kernels.pooled_order(x, top[b], config, length) for b, x in own.items()} if config.init_mode == "pooled" else {}
        out[key] = own, holders, order
    return out


def run_rounds(dealt: DataFrame, parts: dict[int, int], seeds: dict[tuple, tuple], ks: dict[int, list[int]], grid: dict[int, FedConfig], length: int, n_ks: int) -> dict[tuple[int, int, int], tuple[float, int, dict]]:
    """Purity, number of references and report by (grid point, block, k); ``ks`` by block, ``n_ks`` of them in the whole sweep.

    All grid points, blocks and ks share the jobs of a round: the number of jobs is
    that of the rounds, not of the combinations.
    """
    spark = dealt.sparkSession
    clients, split = list(parts), max(parts.values(), default=1) > 1
    chunks = dealt.agg(F.max("chunk")).first()[0] + 1
    starts: dict[tuple, dict] = {}
    state: dict[tuple[int, int, int], np.ndarray] = {}
    for g, config in grid.items():
        key = seeds_key(config)
        own, holders, order = seeds[key]
        if key not in starts:
            starts[key] = {(b, k): c for b, of in ks.items() if b in own for k, c in kernels.initial_global(own[b], of, config, length, order.get(b)).items()}
        state |= {(g, b, k): c for (b, k), c in starts[key].items()}
    where = {key: i % chunks for i, key in enumerate(sorted(state, key=lambda gbk: -gbk[2]))}
    # the sizes each client last reported: a cluster that is empty at the clients of one round need not be empty
    reported: dict[tuple, dict[int, np.ndarray]] = {key: {} for key in state}
    report = {key: {"exchanged": 0, "distances": 0, "sigma": 0.0} for key in state}

    def mine_of(pdf: pd.DataFrame, live, drawn):
        """Of one task: each (key, filters, fit set) that it works on."""
        client, part, chunk, cache = int(pdf.client_id.iloc[0]), int(pdf.part.iloc[0]), int(pdf.chunk.iloc[0]), {}
        blocks = _blocks(pdf, length)
        for key in live:
            if where[key] == chunk and client in drawn[key[0]] and key[1] in blocks:
                x = blocks[key[1]]
                yield key, client, x, _fit_set(x, (client, part, key[1]), grid[key[0]], cache)

    def passes(live: dict, sent: dict, drawn: dict, round_no: int, iters: dict[int, int], final: dict[int, bool]) -> list:
        """One job: local passes at the drawn clients from ``live`` (a matrix, or one for each client), noise at the last of the round."""
        shared = spark.sparkContext.broadcast((live, sent))

        def update(pdf: pd.DataFrame) -> pd.DataFrame:
            rows, (begin, given) = [], shared.value
            for key, client, x, (_, _, _, fit) in mine_of(pdf, begin, drawn):
                c, config = begin[key][client] if isinstance(begin[key], dict) else begin[key], grid[key[0]]
                means, size, cost = kernels.lloyd(fit, c, iters[key[0]], bits=True)
                if final[key[0]] and not split:
                    rows.append((*key, client, *left_client(means, size, cost, given[key], len(x), (*key, round_no, client), config, n_ks)))
                else:
                    rows.append((*key, client, len(x), size.astype(np.int64).tobytes(), cost.tobytes(), means.astype(np.float32).tobytes()))
            return pd.DataFrame(rows, columns=[c.split()[0] for c in UPDATE.split(", ")])

        def together(pdf: pd.DataFrame) -> pd.DataFrame:
            """A client's parts added up, inside the client."""
            key, client = tuple(int(pdf[c].iloc[0]) for c in ("grid_id", "block", "k")), int(pdf.client_id.iloc[0])
            begin, given = shared.value
            now = begin[key][client] if isinstance(begin[key], dict) else begin[key]
            means, sizes = [np.frombuffer(v, np.float32).reshape(key[2], length) for v in pdf.vecs], [np.frombuffer(v, np.int64) for v in pdf["sizes"]]
            mean, size = kernels.aggregate(means, sizes, now, "count_weighted")
            cost, n = np.sum([np.frombuffer(v, np.float64) for v in pdf.costs], axis=0), int(pdf.n_records.sum())
            if final[key[0]]:
                rest = left_client(mean, size, cost, given[key], n, (*key, round_no, client), grid[key[0]], n_ks)
            else:
                rest = n, size.astype(np.int64).tobytes(), cost.tobytes(), mean.astype(np.float32).tobytes()
            return pd.DataFrame([(*key, client, *rest)], columns=pdf.columns)

        wanted = sorted(set().union(*drawn.values()))
        out = dealt.filter(F.col("client_id").isin(wanted)).groupBy("client_id", "part", "chunk").applyInPandas(update, UPDATE)
        if split:
            out = out.groupBy("grid_id", "block", "k", "client_id").applyInPandas(together, UPDATE)
        found = out.collect()
        shared.unpersist()
        return found

    for round_no in range(1, max(c.rounds for c in grid.values()) + 1):
        live = {key: c for key, c in state.items() if round_no <= grid[key[0]].rounds}
        drawn = {g: set(sample_clients(clients, c.client_fraction, round_no, c.seed)) for g, c in grid.items()}
        bound = sum(len(drawn[g]) * (k * length * 4 + k * 16) for g, _, k in live)
        if bound > EXCHANGE * 4:
            raise ValueError("more than the server may gather in a round: pass fewer ks or grid points at once")
        if split:  # a job a pass, since a client's parts must be added up in between
            now, found = live, []
            for done in range(max(grid[g].local_iters for g, _, _ in live)):
                final = {g: done == c.local_iters - 1 for g, c in grid.items()}
                rows = passes(now, live, drawn, round_no, dict.fromkeys(grid, 1), final)
                found += [r for r in rows if final[r.grid_id]]
                now = {}
                for r in rows:
                    if not final[r.grid_id]:
                        now.setdefault((r.grid_id, r.block, r.k), {})[r.client_id] = np.frombuffer(r.vecs, np.float32).reshape(r.k, length)
        else:
            found = passes(live, live, drawn, round_no, {g: c.local_iters for g, c in grid.items()}, dict.fromkeys(grid, True))
        got: dict[tuple, list] = {}
        for r in found:
            got.setdefault((r.grid_id, r.block, r.k), []).append(r)
        for key, rows in got.items():
            rows.sort(key=lambda r: r.client_id)
            (g, b, k), config = key, grid[key[0]]
            means = [np.frombuffer(r.vecs, np.float32).reshape(k, length) for r in rows]
            sizes = [np.frombuffer(r.sizes, np.int64) for r in rows]
            merged, total = kernels.aggregate(means, sizes, state[key], config.agg_mode)
            cost = sum(np.frombuffer(r.costs, np.float64) for r in rows)
            reported[key].update(zip((r.client_id for r in rows), sizes))
            if round_no < config.rounds and len(reported[key]) == len(holders[b]):
                total = sum(reported[key].values())
                merged = kernels.reallocate(merged, total, cost, config.realloc_mode, kernels.rng_of("move", config.seed, g, b, k, round_no))
            state[key] = merged.astype(np.float32)
            report[key]["exchanged"] += sum(2 * k * length * 4 for _ in rows)
            report[key]["distances"] += sum(r.n_records * k * config.local_iters for r in rows)
            report[key]["sigma"] = sigma_for(config, length, min(r.n_records for r in rows), 1, n_ks)
    drawn = {
        g: set(clients if c.score_clients == "all" else sample_clients(clients, c.client_fraction, c.rounds, c.seed)) for g, c in grid.items()
    }
    shared = spark.sparkContext.broadcast((state, _client_sizes(dealt, state, drawn, mine_of, grid) if split else None))

    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        rows, (final, sizes) = [], shared.value
        for key, client, x, (refs, dummies, owner, _) in mine_of(pdf, final, drawn):
            size = None if sizes is None else sizes[(*key, client)]
            rows.append((*key, client, *kernels.purity(x, refs, dummies, owner, final[key], grid[key[0]].purity, size)))
        return pd.DataFrame(rows, columns=[c.split()[0] for c in SCORE.split(", ")])

    by_client: dict[tuple, dict[int, list]] = {}
    for r in dealt.groupBy("client_id", "part", "chunk").applyInPandas(score, SCORE).collect():
        by_client.setdefault((r.grid_id, r.block, r.k), {}).setdefault(r.client_id, []).append((r.n_ref, r.purity))
    out = {}
    for key, own in by_client.items():
        form = grid[key[0]].purity.client_form
        each = [(sum(n for n, _ in v), sum(p for _, p in v) if form == "sum" else sum(n * p for n, p in v) / max(1, sum(n for n, _ in v))) for v in own.values()]
        n = sum(n for n, _ in each)
        out[key] = sum(n * p for n, p in each) / max(1, n), n, report[key]
    return out


def _client_sizes(dealt: DataFrame, state: dict, drawn: dict, mine_of, grid: dict[int, FedConfig]) -> dict[tuple, np.ndarray]:
    """Cluster sizes of clients in parts, as purity counts them; they stay with the client and come back to its parts."""
    shared = dealt.sparkSession.sparkContext.broadcast(state)

    def count(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = [(*key, client, kernels.scope_sizes(x, dummies, shared.value[key], grid[key[0]].purity).tobytes()) for key, client, x, (_, dummies, _, _) in mine_of(pdf, shared.value, drawn)]
        return pd.DataFrame(rows, columns=[c.split()[0] for c in SIZES.split(", ")])

    total: dict[tuple, np.ndarray] = {}
    for r in dealt.groupBy("client_id", "part", "chunk").applyInPandas(count, SIZES).collect():
        key = (r.grid_id, r.block, r.k, r.client_id)
        total[key] = total.get(key, 0) + np.frombuffer(r.sizes, np.int64)
    return total


def as_central(config: FedConfig, passes: int = 10) -> FedConfig:
    """The pooled baseline as one client and one round, without centroid noise unless the budget is finite; its seeds need not leave it."""
    return replace(config, rounds=1, local_iters=passes, client_fraction=1.0, init_mode="pooled", noise_init=False, seed_eps=NO_NOISE)


def ks_in_chunks(ks: dict[int, Iterable[int]], n_grid: int, n_clients: int, length: int) -> list[dict[int, list[int]]]:
    """Ks of one sweep by block, in runs whose exchange stays below ``EXCHANGE``."""
    out, size = [{}], 0
    for k, b in sorted((k, b) for b, of in ks.items() for k in of):
        need = k * length * 4 * n_grid * n_clients
        if out[-1] and size + need > EXCHANGE:
            out.append({})
            size = 0
        out[-1].setdefault(b, []).append(k)
        size += need
    return out
