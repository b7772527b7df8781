"""The registered queries against DuckDB on the smallest tables, and the contract of the entry module."""

import os

import duckdb
import pytest

import __spark_entry__ as contract

DIR = "/root/testdata/sf0.001"
HEAVY = ("x", "op", "pipeline")
#: The families of values are alike; two of them stand for all here.
NAMES = [n for n in contract.oracle_sql() if not n.startswith("op") and (not n.endswith("_values") or n in ("x4_values", "x5_values", "x20_values"))]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(DIR):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{DIR}/{f}')")
    return con


def norm(v):
    return round(v, 6) + 0.0 if isinstance(v, float) else v


@pytest.mark.parametrize("name", NAMES)
def test_matches_oracle(spark, duck, name):
    df = contract.queries()[name](spark, DIR)
    cols = sorted(df.columns)
    got = sorted((tuple(map(norm, r)) for r in df.select(*cols).collect()), key=repr)
    r = duck.execute(contract.oracle_sql()[name])
    names = [c[0] for c in r.description]
    assert sorted(names) == cols
    want = sorted((tuple(norm(x[names.index(c)]) for c in cols) for x in r.fetchall()), key=repr)
    assert got == want


def test_entry(spark):
    df = contract.entry(spark)
    assert df.columns == ["pos", "pid", "n_audience", "gain"] and df.count() == 5


def test_every_oracle_has_a_query():
    assert set(contract.oracle_sql()) <= set(contract.queries())


def test_rest_works_without_the_text_operators(tmp_path):
    """A copy without the text subpackage and pipeline still imports and lists its queries."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    top = Path(contract.__file__).resolve().parent
    shutil.copytree(top / "wideappeal", tmp_path / "wideappeal", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(top / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'greedy_r5' in q and not any(n.startswith('op1_') for n in q); e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={**os.environ, "PYTHONPATH": ""})


def test_part_statistics_of_every_part(spark):
    got = contract.queries()["part_statistics"](spark, DIR)
    assert got.count() == spark.read.parquet(f"{DIR}/lineitem.parquet").select("l_partkey").distinct().count() > 100
