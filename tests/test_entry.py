"""The driver's contract: names match, and a sample of queries agrees with its statement; without the training-data folder too."""

import os
import shutil
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
NAMES = [n for n in entry.queries() if n in entry.oracle_sql() and not n.startswith(("op", "pipeline"))]


def shown(value) -> str:
    return "-" if value is None else repr(round(value, 5) + 0.0) if isinstance(value, float) else str(value)


def rows(columns, found):
    return sorted(tuple(shown(v) for _, v in sorted(zip(columns, r))) for r in found)


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in os.listdir(SF):
        c.execute(f"create view {f.split('.')[0]} as select * from '{SF}/{f}'")
    return c


@pytest.mark.parametrize("name", NAMES[::7])
def test_agrees_with_its_statement(spark, con, name):
    got = entry.queries()[name](spark, SF)
    want = con.execute(entry.oracle_sql()[name])
    columns = [d[0] for d in want.description]
    assert sorted(columns) == sorted(got.columns)
    assert rows(got.columns, map(tuple, got.collect())) == rows(columns, want.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_every_statement_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_without_training_data(tmp_path):
    """What is left imports and registers its queries when the training-data folder and the pipeline are gone."""
    here = os.path.dirname(os.path.abspath(entry.__file__))
    shutil.copytree(f"{here}/cardex", tmp_path / "cardex", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{here}/__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; print(len(e.queries()), sum(n.startswith('op') for n in e.queries()), len(e.oracle_sql()))"
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    said = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env=env, capture_output=True, text=True, check=True).stdout.split()
    assert int(said[0]) == len(NAMES) + len([n for n in entry.queries() if n not in entry.oracle_sql() and not n.startswith(("op", "pipeline"))]) and said[1] == "0" and int(said[2]) == len(NAMES)
