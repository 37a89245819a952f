"""Every query with an SQL twin agrees with DuckDB at the smallest size; the slow ones are left to the driver."""

import glob
import os

import pytest

from ringjoin.registry import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"
SLOW = ("e1_ring7", "e1_ring9", "measured_", "st_ring3_state")


def plain(v):
    if isinstance(v, float):
        return round(v, 6)
    return v


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
@pytest.mark.parametrize("name", [n for n in ORACLES if not n.startswith(SLOW)])
def test_query(spark, name):
    import duckdb

    c = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    df = QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    cur = c.execute(ORACLES[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == cols
    want = sorted(str([plain(r[names.index(k)]) for k in cols]) for r in cur.fetchall())
    assert sorted(str([plain(r[k]) for k in cols]) for r in df.collect()) == want


def test_entry_without_the_training_data_package(tmp_path):
    """The entry module imports and lists its queries where that package is gone."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    shutil.copytree(root / "ringjoin", tmp_path / "ringjoin", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    out = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); print(len(q), any(k.startswith('op') for k in q), 'pipeline' in q)"], cwd=tmp_path, capture_output=True, text=True, env=os.environ | {"PYTHONPATH": ""})
    assert out.stdout.split()[1:] == ["False", "False"], out.stderr
