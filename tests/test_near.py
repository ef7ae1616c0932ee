"""Pairs of filters within a wide radius: every pair, whatever the groups, cells and axes."""

import numpy as np
import pytest

from silocard import baselines
from silocard.config import FedConfig
from silocard.operators import estimate as E
from silocard.operators import kernels, near
from tests.test_whole import encoded_of


def crowd(seed: int, towns: int = 8, people: int = 90, copies: int = 3, noise: float = 0.03) -> np.ndarray:
    """Filters of people in towns: those of a town share bits, those of a person nearly all."""
    rng = np.random.default_rng(seed)
    shared = rng.random((towns, 500)) < 0.3
    own = np.repeat(shared, people, axis=0) | (rng.random((towns * people, 500)) < 0.1)
    rows = np.repeat(own, copies, axis=0)
    return np.unique((rows ^ (rng.random(rows.shape) < noise)).astype(np.uint8), axis=0)


def pairs_of(bits: np.ndarray, radius: int) -> dict:
    x = bits.astype(np.int64)
    d = x.sum(1)[:, None] + x.sum(1) - 2 * x @ x.T
    return {(i, j): d[i, j] for i, j in zip(*np.nonzero(np.triu(d <= radius, 1)))}


@pytest.mark.parametrize("radius", [30, 45, 60])
def test_groups_of_nodes_lose_no_pair(spark, monkeypatch, radius):
    monkeypatch.setattr(E, "GROUP", 400)
    monkeypatch.setattr(E, "SAMPLE", 300)
    bits = crowd(radius)
    want = pairs_of(bits, radius)
    got = {(r.a, r.b): r.apart for r in E.near_pairs(encoded_of(spark, bits), radius, 500).collect()}
    assert got == want and len(want) > 20


def test_bounds_fitted_on_other_rows_lose_no_pair():
    bits, other = crowd(1), np.random.default_rng(2).integers(0, 2, (50, 500)).astype(np.uint8)
    packed, sample = (np.packbits(np.pad(x, ((0, 0), (0, 12))), axis=1, bitorder="little").view("<i8") for x in (bits, other))
    bounds = near.Bounds(*near.fitted(sample, 500))
    side = near.Side(np.arange(len(packed)), packed, bounds.cells(packed), bounds)
    a, b, apart = near.within(side, side, 60)
    assert dict(zip(zip(a.tolist(), b.tolist()), apart.tolist())) == pairs_of(bits, 60)


def test_lone_filters_are_not_scored(spark, monkeypatch):
    def refuse(*_):
        raise AssertionError("a block of one filter was scored")

    bits = np.random.default_rng(3).integers(0, 2, (40, 500))
    encoded = encoded_of(spark, np.concatenate((bits, bits[:5])))
    monkeypatch.setattr(kernels, "dummies_of", refuse)
    row = E.estimate_cardinality_blocked(encoded, 45, FedConfig()).first()
    assert (row.k_star, row.n_blocks, row.largest_block) == (40, 40, 2)


def test_corrupted_records_are_encoded_once(spark, sf, monkeypatch):
    asked = []
    monkeypatch.setattr(baselines, "spoilt_encoded", lambda s, d, real=baselines.spoilt_encoded: asked.append(d) or real(s, d))
    plan = baselines.spoilt_components(spark, sf)._jdf.queryExecution().analyzed().toString()
    assert asked == [sf] and "substring" not in plan.lower()


def test_fine_cells_lose_no_pair_and_meet_once(spark, monkeypatch):
    monkeypatch.setattr(E, "GROUP", 400)
    monkeypatch.setattr(E, "SAMPLE", 300)
    monkeypatch.setattr(near, "CELL", 10)
    bits = crowd(5)
    rows = E.near_pairs(encoded_of(spark, bits), 45, 500).collect()
    assert {(r.a, r.b): r.apart for r in rows} == pairs_of(bits, 45) and len({(r.a, r.b) for r in rows}) == len(rows)


def test_a_group_holds_whole_cells():
    counts = {0: 30, 2: 50, 3: 250, 5: 20, 6: 90, 7: 5}
    begin, parts, groups = near.groups_of(counts, 100)
    assert [int(parts[c]) for c in counts] == [1, 1, 3, 1, 1, 1] and groups == 6
    assert begin[0] == begin[2] and begin[3] == 1 and begin[5] == 4 and begin[6] == begin[7] == 5


def test_a_side_has_sums_for_the_other_sides_cells_only():
    packed = np.packbits(np.pad(crowd(1), ((0, 0), (0, 12))), axis=1, bitorder="little").view("<i8")
    bounds = near.Bounds(*near.fitted(packed[:500], 500))
    cells = bounds.cells(packed)
    some = np.unique(cells)[:3]
    assert near.Side(np.arange(len(packed)), packed, cells, bounds, others=some).sums.shape == (len(packed), 3)
