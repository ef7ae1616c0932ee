"""Queries whose rows once were made up: a table with other rows gives another result."""

import pytest

from silocard import registry


@pytest.fixture(scope="module")
def fewer(spark, sf, tmp_path_factory):
    """The tables with the orders and line items of four clients alone."""
    path = tmp_path_factory.mktemp("fewer")
    for name, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        spark.read.parquet(f"{sf}/{name}.parquet").filter(f"{key} % 10 < 4").write.parquet(f"{path}/{name}.parquet")
    for name in ("customer", "nation"):
        spark.read.parquet(f"{sf}/{name}.parquet").write.parquet(f"{path}/{name}.parquet")
    return str(path)


@pytest.mark.parametrize("name", ["bloom_fpr", "choose_k", "gaussian_sigma", "optimal_window", "radius_exact", "radius_prob", "sample_clients", "separability"])
def test_the_result_comes_from_the_table(spark, sf, fewer, name):
    run = registry.queries()[name]
    here, there = (sorted(map(tuple, run(spark, d).collect())) for d in (sf, fewer))
    assert here and there and here != there
