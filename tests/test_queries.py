"""Registered queries against their SQL on the smallest tables."""

from __future__ import annotations

import glob
import os

import duckdb
import pytest

from graphsparse import workloads

FAST = sorted(set(workloads.ORACLE_SQL) - {"partition_random"})


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for p in glob.glob(f"{sf}/*.parquet"):
        c.sql(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return c


@pytest.mark.parametrize("name", FAST)
def test_query_matches_sql(spark, sf, con, name):
    import pandas as pd

    got, want = workloads.QUERIES[name](spark, sf).toPandas(), con.sql(workloads.ORACLE_SQL[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    a, b = (x[cols].sort_values(cols).reset_index(drop=True) for x in (got, want))
    pd.testing.assert_frame_equal(a, b, check_dtype=False, check_exact=False, rtol=1e-9)


def test_entry_imports_without_the_training_data_part(tmp_path):
    """The entry and the other queries work where that subpackage and the pipeline are absent."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    shutil.copytree(root / "graphsparse", tmp_path / "graphsparse", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    out = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); assert q and not any(n.startswith('op1_') for n in q) and 'pipeline' not in q; e.oracle_sql()"], cwd=tmp_path, env={**os.environ, "PYTHONPATH": str(tmp_path)}, capture_output=True, text=True)
    assert out.returncode == 0, out.stderr


def test_relative_improvements_read_the_events(spark, sf):
    from graphsparse.workloads.measures import relative_improvements

    out = relative_improvements(spark, sf)
    assert [f.rsplit("/", 1)[1] for f in out.inputFiles()] == ["events.parquet"] and out.count() == 5
