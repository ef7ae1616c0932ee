"""The methods for SQL users: functions and table functions registered with a session.

The functions are facades over packed filters (arrays of 64-bit words); in
DataFrame code the column forms in ``functions`` stay inside the JVM.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql import functions as F

from silocard.config import FedConfig, LdpConfig, PurityConfig
from silocard.functions.privacy import ldp_flip_p, packed_rows, unpacked_matrix
from silocard.functions.prng import below, draws_local
from silocard.operators import kernels


def register(spark: SparkSession, length: int = 500) -> None:
    """``hamming_words``, ``ldp_flip_words``, ``bit_frequency``, and the table functions ``make_dummies`` and ``estimate_cardinality``."""

    def hamming_words(a: pd.Series, b: pd.Series) -> pd.Series:
        x, y = unpacked_matrix(a, length), unpacked_matrix(b, length)
        return pd.Series((x != y).sum(1).astype(np.int64))

    def ldp_flip_words(words: pd.Series, eps: pd.Series, key: pd.Series) -> pd.Series:
        bits = unpacked_matrix(words, length)
        seed = LdpConfig().seed
        coins = np.array([draws_local(length, seed, k) < below(ldp_flip_p(e)) for e, k in zip(eps, key)]).reshape(bits.shape)
        return pd.Series(packed_rows(bits ^ coins))

    def bit_frequency(words: pd.Series) -> list:
        return unpacked_matrix(words, length).sum(0).astype(np.int64).tolist()

    hamming_words.__annotations__ = ldp_flip_words.__annotations__ = {"return": pd.Series}
    spark.udf.register("hamming_words", F.pandas_udf(hamming_words, "long", F.PandasUDFType.SCALAR))
    spark.udf.register("ldp_flip_words", F.pandas_udf(ldp_flip_words, "array<bigint>", F.PandasUDFType.SCALAR))
    spark.udf.register("bit_frequency", F.pandas_udf(bit_frequency, "array<bigint>", F.PandasUDFType.GROUPED_AGG))

    class MakeDummies:
        """Flipped copies of one filter."""

        def eval(self, words: list, n: int, p: float) -> Iterator[tuple]:
            bits = unpacked_matrix(pd.Series([words]), length)
            for i in range(n):
                yield i, packed_rows(bits ^ (kernels.rng_of("udtf", i, *words).random(bits.shape) < p))[0].tolist()

    class EstimateCardinality:
        """The central estimate over the rows of a partition of a table of ``words``."""

        def __init__(self) -> None:
            self.rows: list = []
            self.low = self.high = 1

        def eval(self, row: Row, low: int, high: int) -> None:
            self.rows.append(row["words"])
            self.low, self.high = low, high

        def terminate(self) -> Iterator[tuple]:
            if not self.rows:
                return
            x = unpacked_matrix(pd.Series(self.rows), length).astype(np.float32)
            config = PurityConfig(count_scope="records")
            refs, dummies, owner = kernels.dummies_of(x, config.dummy_flip_p, config, FedConfig().seed, 0)
            fit, order, best, k_star = np.concatenate((x, dummies)), kernels.farthest_first(x, self.high), -1.0, self.low
            for k in range(self.low, min(self.high, len(order)) + 1):
                c, _, _ = kernels.lloyd(fit, x[order[:k]], 5)
                _, value = kernels.purity(x, refs, dummies, owner, c, config)
                if value > best + config.tie_tol:
                    best, k_star = value, k
            yield len(self.rows), k_star, float(best)

    spark.udtf.register("make_dummies", F.udtf(MakeDummies, returnType="dummy_no int, words array<bigint>"))
    spark.udtf.register("estimate_cardinality", F.udtf(EstimateCardinality, returnType="n long, k_star int, purity double"))
