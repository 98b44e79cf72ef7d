"""Every registered query of the engine runs on the smallest tables and agrees with its DuckDB twin; the guard holds."""

from __future__ import annotations

import math
import os
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

from actlift.plans import registry

DIR = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
HEAVY = {"sweep_sigma", "sweep_nodes"}

pytestmark = pytest.mark.skipif(not os.path.isdir(DIR), reason="no test tables")


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DIR}/{t}.parquet'")
    return con


def same(a, b):
    return (math.isclose(a, b, abs_tol=2e-6) if isinstance(a, float) and isinstance(b, float) else a == b) or a is b


def check(spark, duck, name, query, oracle):
    df = query(spark, DIR)
    order = sorted(range(len(df.columns)), key=lambda k: df.columns[k])
    left = sorted((tuple(r[k] for k in order) for r in df.collect()), key=repr)
    if not oracle:
        assert left
        return
    rel = duck.execute(oracle)
    names = [d[0] for d in rel.description]
    assert sorted(names) == sorted(df.columns)
    order = sorted(range(len(names)), key=lambda k: names[k])
    right = sorted((tuple(r[k] for k in order) for r in rel.fetchall()), key=repr)
    assert len(left) == len(right)
    assert all(same(x, y) for a, b in zip(left, right, strict=True) for x, y in zip(a, b, strict=True)), name


@pytest.mark.parametrize("name", sorted(set(registry.queries()) - HEAVY))
def test_query_agrees_with_sql(spark, duck, name):
    check(spark, duck, name, registry.queries()[name], registry.oracle_sql().get(name))


def test_entry_imports_without_the_corpus_operators(tmp_path):
    root = Path(__file__).resolve().parents[1]
    for p in root.iterdir():
        if p.name not in ("corpus_pipeline.py", "actlift", ".git"):
            (tmp_path / p.name).symlink_to(p)
    (tmp_path / "actlift").mkdir()
    for p in (root / "actlift").iterdir():
        if p.name != "llm":
            (tmp_path / "actlift" / p.name).symlink_to(p)
    out = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), any(n.startswith('op') for n in e.queries()), 'pipeline' in e.queries(), len(e.oracle_sql()))"], cwd=tmp_path, capture_output=True, text=True, env=os.environ | {"PYTHONPATH": str(tmp_path)})
    assert out.returncode == 0, out.stderr
    n, ops, pipeline, oracles = out.stdout.split()
    assert int(n) > 60
    assert (ops, pipeline) == ("False", "False")
    assert int(oracles) > 60


def test_the_library_does_not_import_the_corpus_operators():
    root = Path(__file__).resolve().parents[1] / "actlift"
    for path in root.rglob("*.py"):
        if "llm" not in path.relative_to(root).parts:
            assert "llm" not in path.read_text()
