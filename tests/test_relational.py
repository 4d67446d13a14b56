"""Registered queries against their SQL on the smallest tables."""

import math

import duckdb
import pytest

from contrastry import queries, relational

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else f"{v:.8g}"
    return None if v is None else str(v)


def agree(df, db, sql):
    columns = sorted(df.columns)
    got = sorted(str([plain(r[c]) for c in columns]) for r in df.collect())
    rel = db.sql(sql)
    assert columns == sorted(rel.columns)
    at = [rel.columns.index(c) for c in columns]
    assert got == sorted(str([plain(r[i]) for i in at]) for r in rel.fetchall())


@pytest.mark.parametrize("name", sorted(relational.QUERIES))
def test_relational(spark, db, name):
    agree(relational.QUERIES[name](spark, SF), db, relational.ORACLE_SQL[name])


@pytest.mark.parametrize("name", ["w_quality_docs", "w_period_orders", "w_metric_mean", "w_fd_orders", "m_snowflake", "m_join_sound", "m_join_agreement", "m_cover", "m_influence_var", "m_fd_two_way", "m_filters", "w_join_supplier", "m_anti"])
def test_methods(spark, db, name):
    agree(queries.QUERIES[name](spark, SF), db, queries.ORACLE_SQL[name])


def test_entry_points_without_the_subpackage(tmp_path):
    """What is left when the operators' folders and the pipeline are gone still imports and registers its queries."""
    import os
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    for name in ("contrastry", "__spark_entry__.py", "corpus_pipeline.py", "bench.py"):
        source = os.path.join(root, name)
        if os.path.isdir(source):
            shutil.copytree(source, tmp_path / name, ignore=shutil.ignore_patterns("__pycache__", "llm"))
        elif os.path.exists(source):
            shutil.copy(source, tmp_path / name)
    ask = "import __spark_entry__ as e; q = e.queries(); assert 'pipeline' not in q and not any(n.startswith('op') for n in q); assert set(e.oracle_sql()) <= set(q); print(len(q))"
    done = subprocess.run([sys.executable, "-c", ask], cwd=tmp_path, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"}, capture_output=True, text=True)
    assert done.returncode == 0, done.stderr
    (tmp_path / "corpus_pipeline.py").unlink(missing_ok=True)
    assert subprocess.run([sys.executable, "-c", ask], cwd=tmp_path, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"}, capture_output=True).returncode == 0
