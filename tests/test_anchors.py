"""Closed-form anchors and invariants that need no engine."""

import math

import numpy as np
import pytest

from silocard.config import EncoderConfig, FedConfig, LdpConfig, PurityConfig
from silocard.functions import distance as D
from silocard.functions import privacy as P
from silocard.functions.encode import size_for_fpr
from silocard.operators import kernels as N
from silocard.operators.federated import sample_clients, sigma_for


def test_flip_probability_and_expected_flips():
    assert P.ldp_flip_p(3) * 500 == pytest.approx(23.713, abs=1e-3)
    assert P.ldp_flip_p(1000) == 0 and P.ldp_flip_p(math.inf) == 0
    flips = [P.ldp_flip_p(e) for e in (1, 2, 3, 4, 5, 10)]
    assert flips == sorted(flips, reverse=True)
    report = P.composition(3, 500, 20)
    assert report["ratio"] == pytest.approx(math.exp(3)) and report["eps_record"] == 60 and report["eps_worst"] == 1500


def test_printed_comparison_would_flip_almost_everything():
    assert (1 - P.ldp_flip_p(3)) * 500 == pytest.approx(476.287, abs=1e-3)


def test_sigma():
    assert P.gaussian_sigma(10, 0.1, 10, 1e-5) == pytest.approx(0.4844805, abs=1e-6)
    assert P.gaussian_sigma(20, 0.1, 10, 1e-5) == pytest.approx(2 * 0.4844805, abs=1e-6)
    assert P.gaussian_sigma(10, 0.1, 1000, 1e-5) == 0
    assert sigma_for(FedConfig(eps_fed=1.0), 500, 200, 1, 1) > sigma_for(FedConfig(eps_fed=1.0), 500, 400, 1, 1)


def test_radius_tail():
    for r, p, want in ((5, 0.04, 0.892364), (6, 0.06, 0.887379), (7, 0.08, 0.937812)):
        assert D.within_radius_exact(r, 500, p) == pytest.approx(want, abs=1e-6)
    with pytest.raises(ValueError):
        D.within_radius_exact(23, 500, 0.1)


def test_separability_and_calibration():
    same, other = D.separability(P.ldp_flip_p(1), 500, 247)
    assert same == pytest.approx(196.6, abs=0.05) and other == pytest.approx(249.4, abs=0.05)
    assert D.calibrated_flip_p(P.ldp_flip_p(4)) == pytest.approx(0.0353, abs=1e-3)
    assert size_for_fpr(20, 6.5e-6) > 400


@pytest.mark.parametrize(("hit", "n_dum", "n_c", "want"), [(8, 8, 8, 1.0), (8, 8, 9, 8 / 9), (6, 8, 10, 0.5)])
def test_purity_formula(hit, n_dum, n_c, want):
    assert hit / max(n_dum + n_c - hit, n_dum) == pytest.approx(want)


def test_settings_are_checked():
    for bad in (lambda: LdpConfig(0), lambda: LdpConfig(rng="x"), lambda: FedConfig(rounds=0), lambda: FedConfig(agg_mode="x"), lambda: PurityConfig(ref_ratio=0), lambda: EncoderConfig(length=0), lambda: FedConfig(client_fraction=0)):
        with pytest.raises(ValueError):
            bad()


def test_clients_are_drawn_at_least_one_and_nest():
    assert len(sample_clients(list(range(10)), 0.01, 1, 1)) == 1
    assert set(sample_clients(list(range(10)), 0.3, 1, 1)) <= set(sample_clients(list(range(10)), 0.5, 1, 1))


def _people(n, copies, seed=0, noise=0.02):
    rng = np.random.default_rng(seed)
    base = rng.random((n, 200)) < 0.45
    rows = np.repeat(base, copies, 0)
    return (rows ^ (rng.random(rows.shape) < noise)).astype(np.float32)


def test_seeding_and_lloyd():
    x = _people(12, 5)
    for method in ("farthest_first", "kmeanspp"):
        at = N.seeds(x, 12, method, N.rng_of(1))
        assert len(set(at.tolist())) == 12
    assert N.farthest_first(x, 6).tolist() == N.farthest_first(x, 12).tolist()[:6]
    c, costs = x[N.farthest_first(x, 12)], []
    for _ in range(4):
        c, size, cost = N.lloyd(x, c, 1)
        costs.append(cost.sum())
    assert all(a >= b - 1e-3 for a, b in zip(costs, costs[1:])) and sorted(size) == [5] * 12
    assert len(N.farthest_first(np.ones((5, 8), np.float32), 4)) == 1 and not len(N.farthest_first(np.zeros((0, 8), np.float32), 3))


def test_federated_equals_central_when_all_take_part_once():
    x = _people(10, 6)
    c = x[N.farthest_first(x, 10)]
    central, _, _ = N.lloyd(x, c, 1)
    parts = [N.lloyd(x[i::3], c, 1) for i in range(3)]
    merged, total = N.aggregate([p[0] for p in parts], [p[1] for p in parts], c, "count_weighted")
    assert np.allclose(merged, central, atol=1e-5) and total.sum() == len(x)


def test_aggregations_and_reallocation():
    now = np.zeros((2, 3), np.float32)
    means, sizes = [np.ones((2, 3), np.float32), 3 * np.ones((2, 3), np.float32), 100 * np.ones((2, 3), np.float32)], [np.array([1, 0]), np.array([3, 0]), np.array([1, 0])]
    assert np.allclose(N.aggregate(means, sizes, now, "median")[0][0], 3) and np.allclose(N.aggregate(means, sizes, now, "median")[0][1], 0)
    assert np.allclose(N.aggregate(means, sizes, now, "count_weighted")[0][0], 22) and np.allclose(N.aggregate(means, sizes, now, "unweighted")[0], 104 / 3)
    moved = N.reallocate(np.array([[0.0, 0, 0], [5, 5, 5]]), np.array([9, 0]), np.array([1.0, 0]), "split_largest", N.rng_of(3))
    assert np.abs(moved[1]).max() < 1 and np.allclose(moved[0], 0)


@pytest.mark.parametrize("mode", ["pooled", "mean_unaligned", "mean_matched"])
def test_start_has_k_centroids_even_beyond_a_clients_data(mode):
    start = N.initial_global([_people(4, 2, 1), _people(3, 2, 2)], [2, 9], FedConfig(init_mode=mode))
    assert start[2].shape == (2, 200) and start[9].shape == (9, 200)


def test_purity_peaks_at_the_truth_without_noise():
    x = _people(8, 10, noise=0.0)
    config = PurityConfig(count_scope="records", dummy_flip_p=0.04)
    refs, dummies, owner = N.dummies_of(x, 0.04, config, "t")
    fit, values = np.concatenate((x, dummies)), {}
    for k in range(2, 14):
        c, _, _ = N.lloyd(fit, x[N.farthest_first(x, k)] if k <= 8 else fit[N.farthest_first(fit, k)], 8)
        n, values[k] = N.purity(x, refs, dummies, owner, c, config)
        assert 0 <= values[k] <= 1 and n == len(refs)
    assert max(values, key=lambda k: (values[k], -k)) == 8
    assert N.purity(x, refs[:0], dummies[:0], owner[:0], x[:2], config) == (0, 0.0)
