"""Components counted over crowds of like filters: the same as over all pairs."""

import numpy as np
import pytest

from silocard.operators import estimate as E
from silocard.operators import near
from tests.test_near import crowd, pairs_of
from tests.test_whole import encoded_of


def components(n: int, pairs) -> int:
    root = list(range(n))

    def top(v):
        while root[v] != v:
            v = root[v]
        return v

    for a, b in pairs:
        root[top(a)] = top(b)
    return sum(top(v) == v for v in range(n))


@pytest.mark.parametrize("radius", [30, 60])
def test_crowds_count_the_components_of_all_pairs(spark, monkeypatch, radius):
    bits = crowd(radius)
    pairs = pairs_of(bits, radius)
    monkeypatch.setattr(E, "GROUP", 300)
    monkeypatch.setattr(E, "SAMPLE", 300)
    row = E.count_components(encoded_of(spark, np.concatenate((bits, bits[:50]))), radius).first()
    assert (row.n_filters, row.n_components) == (len(bits), components(len(bits), pairs))


def test_pairs_of_copies_are_not_compared(spark, monkeypatch):
    """Of 40 people with 50 noisy copies each only middles of crowds reach the search for pairs."""
    rng, asked = np.random.default_rng(5), []
    people = np.repeat(rng.random((40, 500)) < 0.3, 50, axis=0)
    bits = (people ^ (rng.random(people.shape) < 0.018)).astype(np.uint8)
    real = E._pairs_by_bounds
    monkeypatch.setattr(E, "_pairs_by_bounds", lambda nodes, *rest: asked.append(nodes.count()) or real(nodes, *rest))
    assert E.count_components(encoded_of(spark, bits), 60).first().n_components == 40
    assert sum(asked) < len(bits) / 5


def test_rows_far_from_the_middle_are_linked_and_do_not_widen_it():
    row = np.zeros((3, 512), np.uint8)
    row[1, :4] = 1
    row[2, :25] = 1
    packed = np.packbits(row, axis=1, bitorder="little").view("<i8")
    name, kin, middle, reach = near.crowds(np.array([7, 5, 9]), packed, 500, 60)
    assert name.tolist() == [5, 5, 9] and kin.tolist() == [5, 5, 5] and reach.tolist() == [4, 4, 0]
    assert np.array_equal(middle[2], packed[2])


@pytest.mark.parametrize("n", [0, 1, 2])
def test_few_filters(spark, n):
    encoded = encoded_of(spark, np.eye(3, 500, dtype=np.uint8))
    row = E.count_components(encoded.filter(f"record_id < {n}"), 60).first()
    assert (row.n_filters, row.n_components) == (n, min(n, 1))
