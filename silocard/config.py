"""Settings of every step, validated when made."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

NO_NOISE = math.inf


def no_noise(eps: float) -> bool:
    """Infinity, and 1000 as an alias, stand for no noise."""
    return eps >= 1000


@dataclass(frozen=True)
class EncoderConfig:
    """How a record becomes a Bloom filter."""

    length: int = 500
    num_hashes: int = 15
    q: int = 2
    seed: str = "bloom"
    strings: tuple[str, ...] = ("given", "surname", "suburb", "postcode")
    categories: tuple[str, ...] = ("gender",)

    def __post_init__(self) -> None:
        if min(self.length, self.num_hashes, self.q) < 1:
            raise ValueError("length, num_hashes and q must be positive")

    @property
    def words(self) -> int:
        return -(-self.length // 64)


@dataclass(frozen=True)
class LdpConfig:
    eps: float = NO_NOISE
    seed: str = "ldp"
    rng: str = "keyed"  # or "secure": unpredictable, for production

    def __post_init__(self) -> None:
        if self.eps <= 0:
            raise ValueError("eps_ldp must be positive")
        if self.rng not in ("keyed", "secure"):
            raise ValueError("rng is keyed or secure")


@dataclass(frozen=True)
class PurityConfig:
    """References, their dummies, and how a clustering is scored with them."""

    ref_ratio: float = 0.1
    dummies_min: int = 5
    dummies_max: int = 10
    dummy_flip_p: float = 0.04
    count_scope: str = "records_plus_dummies"  # records, dummies_only
    client_form: str = "mean"  # or "sum"
    dummies_in_fit: bool = True
    tie_tol: float = 1e-9

    def __post_init__(self) -> None:
        if not 0 < self.ref_ratio <= 1 or not 0 <= self.dummy_flip_p <= 1 or not 0 <= self.dummies_min <= self.dummies_max:
            raise ValueError("ref_ratio in (0, 1], dummy_flip_p in [0, 1], dummies_min <= dummies_max")
        if self.count_scope not in ("records", "records_plus_dummies", "dummies_only") or self.client_form not in ("mean", "sum"):
            raise ValueError("unknown count_scope or client_form")


@dataclass(frozen=True)
class FedConfig:
    """Rounds of the federated clustering."""

    rounds: int = 5
    local_iters: int = 3
    client_fraction: float = 1.0
    seeding: str = "supported"  # farthest first, but lone seeds only after those that others back; or plain "farthest_first", "kmeanspp"
    support_bits: int = 60  # two seeds this near back each other; about what one edit of a name moves at most
    seed_eps: float = 3.0  # budget a bit of the randomised response behind which seeds leave a client
    init_mode: str = "pooled"  # mean_unaligned, mean_matched
    agg_mode: str = "count_weighted"  # unweighted, unweighted_nonempty, median, trimmed
    realloc_mode: str = "split_largest"  # split_worst_inertia, none
    update_kind: str = "absolute"  # or "delta", with clip_norm
    clip_norm: float | None = None
    eps_fed: float = NO_NOISE
    delta: float = 1e-5
    sensitivity: float | None = None
    sensitivity_rule: str = "inverse_size"  # of a client's data; or "cluster_mean": root of the length over the smallest cluster
    account_sweep: bool = False
    noise_init: bool = True
    seed: int = 1
    score_clients: str = "all"  # all clients report purity after the last round; or only those "drawn" for it
    purity: PurityConfig = field(default_factory=PurityConfig)

    def __post_init__(self) -> None:
        if self.rounds < 1 or self.local_iters < 1 or not 0 < self.client_fraction <= 1 or self.eps_fed <= 0 or self.seed_eps <= 0 or not 0 < self.delta < 1:
            raise ValueError("rounds, local_iters >= 1; client_fraction in (0, 1]; eps_fed, seed_eps > 0; delta in (0, 1)")
        for value, known in ((self.seeding, ("farthest_first", "kmeanspp", "supported")), (self.init_mode, ("pooled", "mean_unaligned", "mean_matched")),
                             (self.agg_mode, ("count_weighted", "unweighted", "unweighted_nonempty", "median", "trimmed")),
                             (self.realloc_mode, ("split_largest", "split_worst_inertia", "none")), (self.update_kind, ("absolute", "delta")), (self.sensitivity_rule, ("inverse_size", "cluster_mean"))):
            if value not in known:
                raise ValueError(f"{value} is none of {known}")
