"""Numeric kernels on 0/1 matrices: seeding, K-means, dummies, purity. Pure numpy, no Spark."""

from __future__ import annotations

import hashlib

import numpy as np

from silocard.config import FedConfig, PurityConfig
from silocard.functions.privacy import ldp_flip_p


#: Clusters up to which a product sums their rows faster than sorting them does.
FEW = 64


def rng_of(*keys: object) -> np.random.Generator:
    return np.random.default_rng(int.from_bytes(hashlib.md5("|".join(map(str, keys)).encode()).digest()[:8], "little"))


def sq_distances(x: np.ndarray, c: np.ndarray, norm: np.ndarray | None = None) -> np.ndarray:
    """Squared distances of rows of ``x`` (of squared lengths ``norm``) to rows of ``c``."""
    return np.maximum(((x * x).sum(1) if norm is None else norm)[:, None] - 2 * (x @ c.T) + (c * c).sum(1), 0)


def nearest(x: np.ndarray, c: np.ndarray, tile: int = 2048, norm: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Nearest centroid (lowest id of equals) and its squared distance, a tile of rows at a time."""
    who, far = np.empty(len(x), np.int64), np.empty(len(x), np.float32)
    for a in range(0, len(x), tile):
        d = sq_distances(x[a : a + tile], c, None if norm is None else norm[a : a + tile])
        who[a : a + tile] = d.argmin(1)
        far[a : a + tile] = d[np.arange(len(d)), who[a : a + tile]]
    return who, far


def farthest_first(x: np.ndarray, k: int) -> np.ndarray:
    """Indices of up to ``k`` rows, each the farthest from those before; stops when all rows are covered.

    The choice for a smaller k is a prefix of that for a larger one.
    """
    if not len(x) or k < 1:
        return np.empty(0, np.int64)
    chosen, far = [0], sq_distances(x, x[:1])[:, 0]
    while len(chosen) < k:
        best = int(far.argmax())
        if far[best] <= 1e-6:
            break
        chosen.append(best)
        np.minimum(far, sq_distances(x, x[best : best + 1])[:, 0], out=far)
    return np.array(chosen)


def supported(x: np.ndarray, k: int, bits: float, tile: int = 1024) -> np.ndarray:
    """Farthest-first among the rows that another row backs (within ``bits``), then among the others.

    A spoilt record stands alone and far off, so plain farthest-first takes it
    before many real ones.
    """
    backed = np.concatenate([(sq_distances(x[a : a + tile], x) <= bits).sum(1) > 1 for a in range(0, len(x), tile)]) if len(x) else np.zeros(0, bool)
    first, rest = np.flatnonzero(backed), np.flatnonzero(~backed)
    chosen = first[farthest_first(x[first], k)]
    if len(chosen) < k and len(rest):
        far = np.min([sq_distances(x[rest], x[chosen]).min(1)], 0) if len(chosen) else np.full(len(rest), np.inf)
        chosen = np.concatenate((chosen, rest[np.argsort(-far, kind="stable")[: k - len(chosen)]]))
    return chosen


def kmeanspp(x: np.ndarray, k: int, rng: np.random.Generator) -> np.ndarray:
    """Indices of up to ``k`` rows, each drawn by squared distance from those before."""
    if not len(x) or k < 1:
        return np.empty(0, np.int64)
    chosen = [int(rng.integers(len(x)))]
    far = sq_distances(x, x[chosen])[:, 0].astype(np.float64)
    while len(chosen) < k and far.sum() > 1e-6:
        best = int(rng.choice(len(x), p=far / far.sum()))
        chosen.append(best)
        np.minimum(far, sq_distances(x, x[best : best + 1])[:, 0], out=far)
    return np.array(chosen)


def seeds(x: np.ndarray, k: int, method: str, rng: np.random.Generator) -> np.ndarray:
    return kmeanspp(x, k, rng) if method == "kmeanspp" else farthest_first(x, k)


def summed(x: np.ndarray, who: np.ndarray, size: np.ndarray, bits: bool, tile: int = 2048) -> np.ndarray:
    """Sums of the rows of each cluster that has any; few clusters of 0/1 rows by a product, whose sums of ones are exact."""
    used = np.flatnonzero(size)
    if bits and len(size) <= FEW:
        out = np.zeros((len(size), x.shape[1]))
        for a in range(0, len(x), tile):
            own = who[a : a + tile]
            held = np.zeros((len(size), len(own)), np.float32)
            held[own, np.arange(len(own))] = 1
            out += held @ x[a : a + tile]
        return out[used].astype(np.float32)
    return np.add.reduceat(x[np.argsort(who, kind="stable")], np.concatenate(([0], np.cumsum(size[used])[:-1])), axis=0)


def lloyd(x: np.ndarray, c: np.ndarray, passes: int, tol: float = 0.0, bits: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Centroids after ``passes``, the sizes of their clusters and their inertia; empty clusters keep their centroid. ``bits``: all of ``x`` is 0 or 1."""
    size, cost = np.zeros(len(c), np.int64), np.zeros(len(c))
    norm = np.einsum("ij,ij->i", x, x) if bits else None  # a number of ones, whatever the order of the sum
    for _ in range(passes):
        who, far = nearest(x, c, norm=norm)
        size = np.bincount(who, minlength=len(c))
        cost = np.bincount(who, far, len(c))
        used = np.flatnonzero(size)
        fresh = c.copy()
        if len(used):
            fresh[used] = summed(x, who, size, bits) / size[used][:, None]
        moved = float(((fresh - c) ** 2).sum())
        c = fresh
        if moved <= tol:
            break
    return c, size, cost


def dummies_of(x: np.ndarray, p: float, config: PurityConfig, *keys: object) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Reference rows, their dummies, and which reference each dummy copies."""
    rng = rng_of("refs", *keys)
    n = int(np.ceil(len(x) * config.ref_ratio)) if len(x) else 0
    refs = np.sort(rng.permutation(len(x))[:n])
    many = rng.integers(config.dummies_min, config.dummies_max + 1, n)
    owner = np.repeat(np.arange(n), many)
    base = x[refs][owner].astype(bool) if n else np.zeros((0, x.shape[1]), bool)
    flips = rng_of("flips", *keys).random(base.shape, np.float32) < p  # the same coins for every p
    return refs, (base ^ flips).astype(np.float32), owner


def scope_sizes(x: np.ndarray, dummies: np.ndarray, c: np.ndarray, config: PurityConfig) -> np.ndarray:
    """How many filters of the counted kinds lie in each cluster."""
    size = np.zeros(len(c), np.int64)
    for rows, wanted in ((x, config.count_scope != "dummies_only"), (dummies, config.count_scope != "records")):
        if wanted:
            size += np.bincount(nearest(rows, c)[0], minlength=len(c))
    return size


def purity(x: np.ndarray, refs: np.ndarray, dummies: np.ndarray, owner: np.ndarray, c: np.ndarray, config: PurityConfig, size: np.ndarray | None = None) -> tuple[int, float]:
    """Number of scored references and the client's purity; ``size`` counts the whole client where ``x`` is a part of it."""
    if not len(owner):
        return 0, 0.0
    size = scope_sizes(x, dummies, c, config) if size is None else size
    return purity_of(nearest(x[refs], c)[0], nearest(dummies, c)[0], owner, size, config)


def purity_of(home: np.ndarray, of_dummies: np.ndarray, owner: np.ndarray, size: np.ndarray, config: PurityConfig) -> tuple[int, float]:
    """The same from the clusters of the references and their dummies."""
    many = np.bincount(owner, minlength=len(home))
    if not many.any():
        return 0, 0.0
    hit = np.bincount(owner, of_dummies == home[owner], len(home))
    scored = many > 0
    value = (hit / np.maximum(np.maximum(many + size[home] - hit, many), 1))[scored]
    return int(scored.sum()), float(value.mean() if config.client_form == "mean" else value.sum())


def reallocate(c: np.ndarray, size: np.ndarray, cost: np.ndarray, mode: str, rng: np.random.Generator) -> np.ndarray:
    """Re-seed empty clusters beside the largest (or costliest) ones, with a small jitter."""
    empty = np.flatnonzero(size == 0)
    if mode == "none" or not len(empty) or len(empty) == len(c):
        return c
    rank = size.astype(float) if mode == "split_largest" else cost.astype(float)
    c, rank = c.copy(), rank.copy()
    for e in empty:
        big = int(rank.argmax())
        c[e] = c[big] + rng.normal(0, 0.05, c.shape[1])
        rank[big] /= 2
        rank[e] = rank[big]
    return c


def aggregate(means: list[np.ndarray], sizes: list[np.ndarray], now: np.ndarray, mode: str) -> tuple[np.ndarray, np.ndarray]:
    """Server step: one centroid table from the clients' noisy means and sizes."""
    m, n = np.stack(means), np.stack(sizes).astype(np.float64)
    total = n.sum(0)
    if mode == "unweighted":
        return m.mean(0), total
    if mode in ("median", "trimmed"):
        held = np.where(n[:, :, None] > 0, m, np.nan)
        some = total > 0
        out = now.copy()
        if mode == "median":
            out[some] = np.nanmedian(held[:, some], axis=0)
        else:
            for j in np.flatnonzero(some):
                own = np.sort(m[n[:, j] > 0, j], axis=0)
                cut = len(own) // 5
                out[j] = own[cut : len(own) - cut].mean(0)
        return out.astype(np.float32), total
    w = n if mode == "count_weighted" else (n > 0).astype(np.float64)
    share = w / np.maximum(w.sum(0), 1)
    return np.where(total[:, None] > 0, np.einsum("ck,ckl->kl", share, m), now).astype(np.float32), total


def pooled_order(own: list[np.ndarray], most: int, config: FedConfig, length: int = 500) -> tuple[np.ndarray, np.ndarray]:
    """The clients' seeds together, and the order in which up to ``most`` are chosen; copies of one filter are further apart by what the seeds' response turns."""
    pool, p = np.concatenate(own).astype(np.float32), ldp_flip_p(config.seed_eps)
    if len(own) == 1:  # already in the order of choice
        return pool, np.arange(len(pool))
    if config.seeding == "supported":
        return pool, supported(pool, most, config.support_bits + 2 * p * (1 - p) * length)
    return pool, seeds(pool, most, config.seeding, rng_of("start", config.seed))


def initial_global(own: list[np.ndarray], ks: list[int], config: FedConfig, length: int = 500, pooled: tuple[np.ndarray, np.ndarray] | None = None) -> dict[int, np.ndarray]:
    """Start centroids for every k from the clients' seeds."""
    rng, out = rng_of("start", config.seed), {}
    if config.init_mode == "pooled":
        pool, order = pooled_order(own, max(ks), config, length) if pooled is None else pooled
        for k in ks:
            at = order[:k]
            if len(at) < k:
                at = np.concatenate((at, rng.integers(0, len(pool), k - len(at))))
            out[k] = pool[at]
        return out
    for k in ks:
        padded = [s[:k] if len(s) >= k else np.concatenate((s, s[rng.integers(0, len(s), k - len(s))])) for s in own if len(s)]
        if config.init_mode == "mean_matched":
            for i in range(1, len(padded)):
                d, free, match = sq_distances(padded[0], padded[i]), np.ones(k, bool), np.zeros(k, np.int64)
                for j in range(k):
                    match[j] = int(np.where(free, d[j], np.inf).argmin())
                    free[match[j]] = False
                padded[i] = padded[i][match]
        out[k] = np.mean(padded, 0).astype(np.float32)
    return out
