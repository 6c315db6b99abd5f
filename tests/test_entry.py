import os
import shutil
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry
from catseries.queries import ORACLES, QUERIES
from catseries.workloads import COUNTS

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_entry_runs(spark):
    df = entry.entry(spark)
    assert df.columns == ["series_id", "distance", "rank"]
    df.collect()


def test_registry():
    assert set(ORACLES) <= set(QUERIES) and set(QUERIES) <= set(entry.queries()) and set(ORACLES) <= set(entry.oracle_sql())


@pytest.mark.parametrize("pipeline", [True, False])
def test_stands_without_the_llm_folders(tmp_path, pipeline):
    """With and without corpus_pipeline.py: the rest lists its queries, and none of the folder's."""
    root = Path(__file__).resolve().parents[1]
    copy = tmp_path / "repo"
    shutil.copytree(root, copy, ignore=shutil.ignore_patterns("llm", ".git", "__pycache__", *([] if pipeline else ["corpus_pipeline.py"])))
    code = "import __spark_entry__ as e; names = set(e.queries()); assert names == set(e.queries()) and not any(n.startswith('op') or n == 'pipeline' for n in names); assert set(e.oracle_sql()) <= names and len(names) > 80"
    subprocess.run([sys.executable, "-c", code], cwd=copy, check=True, env=os.environ | {"PYTHONPATH": str(copy)})


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def plain(v):
    return round(v, 6) if isinstance(v, float) else v


CORE = {name: (QUERIES[name], sql) for name, sql in ORACLES.items()} | COUNTS


@pytest.mark.parametrize("name", sorted(CORE))
def test_sql_says_the_same(spark, sf, con, name):
    make, sql = CORE[name]
    want = con.sql(sql)
    got = make(spark, sf).select(*want.columns)
    key = lambda r: tuple((v is None, str(v)) for v in r)
    assert sorted((tuple(map(plain, r)) for r in got.collect()), key=key) == sorted((tuple(map(plain, r)) for r in want.fetchall()), key=key)
