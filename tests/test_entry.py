"""The driver's contract: queries and oracles fit together, and the rest works without the optional parts."""

import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
NAMES = ["req_keyword_time_box", "slices_rhythm_rows", "edge_aware_match_cells", "edge_aware_round_cells", "compat_pairs_blocked", "tree_bundle_5", "affected_relaxed", "viewport_zoom", "faithfulness", "rollup_measures", "asof_previous_event"]


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_flagship(spark):
    assert entry.entry(spark).count() > 0


@pytest.mark.parametrize("name", NAMES)
def test_query_against_sql(spark, data, name):
    con = duckdb.connect()
    for f in os.listdir(data):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{data}/{f}'")
    want = con.execute(entry.oracle_sql()[name])
    columns = [d[0] for d in want.description]
    got = entry.queries()[name](spark, data)
    assert sorted(got.columns) == sorted(columns)
    assert sorted(map(tuple, got.select(*columns).collect()), key=repr) == sorted(want.fetchall(), key=repr)


def test_without_the_optional_parts(tmp_path):
    for name in ("__spark_entry__.py", "edgeloom"):
        os.symlink(f"{ROOT}/{name}", tmp_path / name) if name != "edgeloom" else None
    (tmp_path / "edgeloom").mkdir()
    for name in os.listdir(f"{ROOT}/edgeloom"):
        if name not in ("llm", "__pycache__"):
            os.symlink(f"{ROOT}/edgeloom/{name}", tmp_path / "edgeloom" / name)
    code = "import sys; sys.path.insert(0, '.'); import __spark_entry__ as e; q = e.queries(); assert 'edges_trade' in q and not any(k.startswith('op1_') for k in q); print('fine')"
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    assert "fine" in subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True, text=True, env=env).stdout
