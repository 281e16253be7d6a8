"""Registered queries against their SQL on the smallest tables, and without the optional subpackage."""

import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

from strsim import surround, workloads  # noqa: F401

TABLES = surround.TABLES
SOME = [n for n in workloads.ORACLES if not n.startswith("accuracy")]


@pytest.fixture(scope="session")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return c


def rows(columns, data):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    norm = lambda v: round(float(v), 6) + 0.0 if isinstance(v, float) else v
    return sorted((tuple(norm(r[i]) for i in order) for r in data), key=repr)


@pytest.mark.parametrize("name", SOME)
def test_equals_sql(spark, sf, duck, name):
    cur = duck.execute(workloads.ORACLES[name])
    want = rows([d[0] for d in cur.description], cur.fetchall())
    df = workloads.QUERIES[name](spark, sf)
    assert rows(df.columns, df.collect()) == want


@pytest.mark.parametrize("name", [n for n in workloads.QUERIES if n not in workloads.ORACLES])
def test_runs(spark, sf, name):
    assert workloads.QUERIES[name](spark, sf).count() > 0


def test_entry_without_the_optional_part(tmp_path):
    root = Path(__file__).resolve().parents[1]
    code = f"""
import sys
sys.path.insert(0, {str(root)!r})
class Gone:
    def find_spec(self, name, path=None, target=None):
        if name == "strsim.llm" or name.startswith("strsim.llm."):
            raise ModuleNotFoundError(name=name)
sys.meta_path.insert(0, Gone())
import __spark_entry__ as e
assert len(e.queries()) > 100 and not any(q.startswith("op") and "_" in q and q[2].isdigit() for q in e.queries()) and "pipeline" not in e.queries()
"""
    subprocess.run([sys.executable, "-c", code], check=True, cwd=tmp_path)
