"""Passes over 0/1 rows: the faster sums change no bit of the result."""

import numpy as np
import pytest

from silocard.operators import kernels


@pytest.mark.parametrize("k", [1, 5, kernels.FEW, kernels.FEW + 1])
def test_passes_over_bits_equal_those_over_numbers(k):
    x = (np.random.default_rng(k).random((5000, 500)) < 0.5).astype(np.float32)
    start = np.concatenate((x[: k - 1], np.full((1, 500), 9, np.float32)))  # one cluster stays empty unless it is the only one
    for one, other in zip(kernels.lloyd(x, start, 3), kernels.lloyd(x, start, 3, bits=True)):
        assert np.array_equal(one, other) and one.dtype == other.dtype
