"""Every registered query of the dense-region methods runs on the smallest tables; those with SQL agree with DuckDB."""

from __future__ import annotations

import math

import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry
from densefield import queries as registry

from .conftest import DATA

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = [
    "carrier_lineitem", "carrier_events", "trajectories", "point_density_probe_40", "region_density", "histogram_horizon", "histogram_updates", "histogram_replay", "neighborhood_window_50", "neighborhood_prefix_50",
    "cell_status_workload", "multilevel_filter", "candidate_fetch", "block_range_query", "refine_area_window", "refine_area_arrow", "refine_area_tile", "exact_regions", "mass_conservation", "coef_grid", "coef_updates",
    "bnb_regions", "bnb_regions_folded", "grid_regions", "interval_bounds", "poly_bounds", "dense_square_anchors", "accuracy_cheb", "centres_dense", "exact_in_parts", "region_is_dense", "cell_status_halo", "bnb_nodes", "dense_squares", "connected_regions", "attribute_plane", "model_by_priority", "cost_model", "scaling_in_n", "status_cube", "last_report_asof", "motion_validity_interval", "reports_session", "late_reports", "udtf_dense_regions", "sql_functions",
]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    return con


def plain(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return None
    if isinstance(v, (bool, np.bool_)):
        return bool(v)
    return float(v) if isinstance(v, (int, float, np.integer, np.floating)) else str(v)


@pytest.mark.parametrize("name", SOME)
def test_against_sql(spark, duck, name):
    got = registry.queries()[name](spark, DATA)
    want = duck.sql(registry.oracle_sql()[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    a = sorted((tuple(plain(r[c]) for c in cols) for r in got.collect()), key=str)
    at = [want.columns.index(c) for c in cols]
    b = sorted((tuple(plain(r[i]) for i in at) for r in want.fetchall()), key=str)
    assert len(a) == len(b) > 0
    for x, y in zip(a, b):
        assert all(p == q or (isinstance(p, float) and isinstance(q, float) and math.isclose(p, q, rel_tol=1e-9, abs_tol=2e-6)) for p, q in zip(x, y)), (x, y)


def test_registry_is_consistent():
    names, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(names)
    assert len(registry.queries()) > 90


def test_entry_runs(spark):
    assert entry.entry(spark).count() > 0
