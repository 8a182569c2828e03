"""Every interval query against its SQL on the smallest tables, and the parts that may be removed."""

from __future__ import annotations

import os
import shutil
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry_point
from timeplane.catalogue_relational import ORACLES, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = {"generated_versions"}  # random numbers that SQL has not


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    got = [tuple(r[c] for c in cols) for r in df.collect()]
    if name not in ORACLES:
        assert got and name in SLOW
        return
    found = duck.execute(ORACLES[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == cols
    want = [tuple(dict(zip(names, r, strict=True))[c] for c in cols) for r in found.fetchall()]
    key = lambda r: tuple((v is None, str(v)) for v in r)
    assert sorted(got, key=key) == sorted(want, key=key)


def test_flagship(spark):
    assert entry_point.entry(spark).count() > 0


@pytest.mark.parametrize("left", [(), ("corpus_pipeline.py",)])
def test_entry_without_the_optional_parts(left, tmp_path):
    """In a copy without the subpackage, its tests and, or not, the pipeline: the rest imports, registers and has a catalogue."""
    home = Path(__file__).resolve().parents[1]
    for part in ("timeplane", "tests", "__spark_entry__.py", "bench.py", "corpus_pipeline.py"):
        if (home / part).is_dir():
            shutil.copytree(home / part, tmp_path / part, ignore=shutil.ignore_patterns("__pycache__"))
        elif (home / part).exists():
            shutil.copy(home / part, tmp_path / part)
    for folder in ("timeplane/llm", "tests/llm"):
        shutil.rmtree(tmp_path / folder, ignore_errors=True)
    if not left:
        (tmp_path / "corpus_pipeline.py").unlink(missing_ok=True)
    code = """
import sys
import __spark_entry__ as e, bench
from timeplane import sqlapi, catalogue_relational
from timeplane.streaming import joins
names = e.queries()
assert set(catalogue_relational.QUERIES) == set(names) and "join_slab_split" in names
assert set(e.oracle_sql()) <= set(names)
assert not any(m.startswith("timeplane.llm") or m == "corpus_pipeline" for m in sys.modules)
"""
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True, text=True, timeout=120, env={**os.environ, "PYTHONPATH": str(tmp_path)})
    assert done.returncode == 0, done.stderr
    found = subprocess.run([sys.executable, "-m", "pytest", "tests", "-q", "--collect-only", "-p", "no:cacheprovider"], cwd=tmp_path, capture_output=True, text=True, timeout=120, env={**os.environ, "PYTHONPATH": str(tmp_path)})
    assert found.returncode == 0, found.stdout + found.stderr
