"""The pooled sweep works off differences between ks; every k has the clusters of plain passes."""

from dataclasses import replace

import numpy as np
import pytest

from silocard.config import FedConfig, PurityConfig
from silocard.functions.privacy import packed_rows
from silocard.operators import central, estimate, federated, kernels
from silocard.operators.federated import as_central
from silocard.workloads import encoded_set

RECORDS = as_central(FedConfig(purity=PurityConfig(count_scope="records")))


def records(people: int, copies: int, spoilt: float, twins: int = 0) -> np.ndarray:
    rng = np.random.default_rng(people)
    own = (rng.random((8, 500)) < 0.4)[rng.integers(0, 8, people)] ^ (rng.random((people, 500)) < 0.12)
    own[:twins] = own[0] ^ (np.arange(500) == np.arange(twins)[:, None])  # one bit from the first: many ties
    x = own[rng.integers(0, people, people * copies)]
    return x ^ ((rng.random(x.shape) < 0.03) & (rng.random((len(x), 1)) < spoilt))


def plain(x: np.ndarray, ks: list[int], config: FedConfig) -> dict[int, tuple[int, float]]:
    x, p = x.astype(np.float32), config.purity
    start = kernels.initial_global([x[kernels.supported(x, max(ks), config.support_bits)]], ks, config)
    refs, dummies, owner = kernels.dummies_of(x, p.dummy_flip_p, p, config.seed, 0, 0, 7)
    fit = np.concatenate((x, dummies)) if p.dummies_in_fit else x
    return {k: kernels.purity(x, refs, dummies, owner, kernels.lloyd(fit, start[k], config.local_iters, bits=True)[0], p) for k in ks}


@pytest.mark.parametrize("x", [records(60, 6, 0), records(90, 4, 0.3), records(40, 3, 0, twins=12), records(30, 1, 0), records(1, 3, 0)], ids=["copies", "spoilt", "twins", "single", "one"])
@pytest.mark.parametrize("purity", [PurityConfig(count_scope="records"), PurityConfig(dummies_in_fit=False), PurityConfig(ref_ratio=0.5, dummies_min=0, dummies_max=2, dummy_flip_p=0.3)], ids=["records", "out", "wide"])
def test_every_k_has_the_purity_of_plain_passes(x, purity):
    config, distinct = replace(RECORDS, purity=purity), len(np.unique(x, axis=0))
    ks = sorted({1, *range(2, distinct, 5), distinct, distinct + 3})  # the last more than there are filters
    want = plain(x, ks, config)
    got = {k: (n, value) for k, value, n in central.block_purities(np.array(packed_rows(x.astype(np.uint8))), 500, ks, config, 7, {})}
    assert got.keys() == want.keys() and all(got[k][0] == want[k][0] and got[k][1] == pytest.approx(want[k][1], abs=1e-9) for k in ks)


def test_work_is_a_small_part_of_all_distances(monkeypatch):
    x, done = records(400, 5, 0), []
    plain_products = central.Block.products
    monkeypatch.setattr(central.Block, "products", lambda self, rows, c, norm: done.append(len(rows) * len(c)) or plain_products(self, rows, c, norm))
    ks = list(range(250, 400, 10))
    found = central.block_purities(np.array(packed_rows(x.astype(np.uint8))), 500, ks, RECORDS, 7, {})
    assert len(found) == len(ks) and sum(done) < 0.05 * len(x) * sum(ks) * 4  # of four of the ten passes, and without dummies


def test_pooled_set_is_one_group_however_large(spark, sf, monkeypatch):
    encoded, ks, grid = encoded_set(spark, sf, 24, False, 1000.0).cache(), [16, 20, 24], {0: FedConfig(), 3: FedConfig(purity=PurityConfig(dummy_flip_p=0.1))}
    pooled = {g: as_central(replace(c, purity=replace(c.purity, count_scope="records"))) for g, c in grid.items()}
    want = sorted(estimate.purity_curve(estimate.pooled(encoded), ks, pooled).collect())
    monkeypatch.setattr(federated, "PART", 50)  # a client of more records is cut into parts, which draw references of their own
    assert sorted(estimate.central_curve(encoded, ks, grid).collect()) == want
    encoded.unpersist()
