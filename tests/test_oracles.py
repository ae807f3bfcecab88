"""Registered queries against the same question in DuckDB, on the smallest tables."""

import os

import duckdb
import pytest

from flowtrace import workloads
from flowtrace.sources.tables import TABLES

SF = "/root/testdata/sf0.001"
NAMES = ["tax_leaves", "combos_missing_all", "treatments_by_flow", "filter_exact_coverage", "trace_up_dag", "trace_down_cyclic", "trace_origins", "tax_lint", "tax_rename_move", "tax_retire", "refresh_after_extension", "admin_groups", "validate_displayed", "validate_gap", "slice_impacted", "bgp_optional", "clause_order_planned", "fuse_align", "report_cube", "discover_reconcile", "discover_containment", "stream_discover", "stream_sessions", "stream_stale", "stream_windows", "base_pairwise", "base_recursive_cte", "ingest_systems", "ingest_flows", "ingest_taxonomy", "ingest_unknown", "admin_versions", "filter_treatment", "trace_path_status", "discover_delay", "partition_skew"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        p = f"{SF}/{t}.parquet"
        c.execute(f"create view {t} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables here")
@pytest.mark.parametrize("name", NAMES)
def test_same_rows(spark, duck, name):
    df = workloads.QUERIES[name](spark, SF)
    cur = duck.execute(workloads.SQL[name])
    cols = [c[0] for c in cur.description]
    assert sorted(cols) == sorted(df.columns)
    want = sorted((str(r) for r in cur.fetchall()))
    assert sorted(str(tuple(r[c] for c in cols)) for r in df.collect()) == want


def test_entry_imports_without_training_data_operators(monkeypatch):
    import importlib.util

    import __spark_entry__ as e

    found = importlib.util.find_spec
    monkeypatch.setattr(importlib.util, "find_spec", lambda name, *a: None if name in ("flowtrace.llm", "corpus_pipeline") else found(name, *a))
    assert set(e.queries()) == set(workloads.QUERIES)
