"""Streams over tables that are one file or a folder of files."""

import shutil

import duckdb
import numpy as np
import pytest

from silocard.streaming import visitors


@pytest.mark.parametrize("folder", [False, True])
def test_streamed_hosts_of_a_table_in_many_files(spark, sf, tmp_path, folder):
    pages = spark.read.parquet(f"{sf}/pages.parquet").unionByName(spark.createDataFrame([(10_000_010, None, ""), (10_000_003, "no host", "")], "page_id long, url string, html string"))
    if folder:
        pages.repartition(3).write.parquet(str(tmp_path / "pages.parquet"))
    else:
        pages.coalesce(1).write.parquet(str(tmp_path / "one"))
        shutil.copy(next((tmp_path / "one").glob("*.parquet")), tmp_path / "pages.parquet")
    got = {r.silo: r.hosts for r in visitors.QUERIES["streaming_hosts"](spark, str(tmp_path)).collect()}
    view = f"{tmp_path}/pages.parquet" + ("/*.parquet" if folder else "")
    want = dict(duckdb.sql(visitors.ORACLES["streaming_hosts"].replace("FROM pages", f"FROM '{view}'")).fetchall())
    assert got == want and np.sum(list(got.values())) > 10
