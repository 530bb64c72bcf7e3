"""Queries that once made their data up follow the given tables."""

from __future__ import annotations

import os

import pytest

import __spark_entry__ as entry

from .conftest import DATA

NAMES = [
    "sql_functions",
    "query_times",
    "memory_bytes",
    "interval_bounds",
    "generated_objects",
    "cheb_basis",
]


@pytest.mark.parametrize("name", NAMES)
def test_answer_follows_the_table(spark, tmp_path, name):
    for t in os.listdir(DATA):
        if t not in ("orders.parquet", "customer.parquet"):
            os.symlink(f"{DATA}/{t}", tmp_path / t)
    for t, key in (("orders", "o_orderkey"), ("customer", "c_custkey")):
        spark.read.parquet(f"{DATA}/{t}.parquet").where(f"{key} % 3 = 1").write.parquet(str(tmp_path / f"{t}.parquet"))
    rows = [sorted(map(str, entry.queries()[name](spark, d).collect())) for d in (DATA, str(tmp_path))]
    assert rows[0] != rows[1] and rows[1]
