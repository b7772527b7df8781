"""The corpus pipeline on small tables: stage by stage, against the operators' brute-force meaning."""

import pandas as pd
import pytest

import __spark_entry__ as contract
import corpus_pipeline as pipeline

DIR = "/root/testdata/sf0.001"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    """Rows after every stage, each written and read again."""
    docs, out = spark.read.parquet(f"{DIR}/documents.parquet"), []
    for name, stage in pipeline.STAGES:
        path = str(tmp_path_factory.mktemp("stage") / name)
        stage(spark, docs, DIR).write.parquet(path)
        docs = spark.read.parquet(path)
        out.append((name, docs.toPandas()))
    return out


def test_stages(stages):
    assert [n for n, _ in stages] == ["quality", "near_dedup", "decontaminate", "mix", "shard"]
    before = pd.read_parquet(f"{DIR}/documents.parquet")
    for name, rows in stages[:4]:
        assert list(rows.columns) == COLUMNS
        assert set(rows["doc_id"]) <= set(before["doc_id"])
        if name != "mix":
            assert rows["doc_id"].is_unique
        before = rows
    last = stages[4][1]
    assert list(last.columns) == [*COLUMNS, "shard", "slot"] and len(last) == len(stages[3][1])
    for _, g in last.groupby("shard"):
        assert sorted(g["slot"]) == list(range(len(g)))


def test_one_of_each_group_of_copies_stays(stages):
    q, n = stages[0][1], stages[1][1]
    assert set(n["text"]) <= set(q["text"]) and n["text"].is_unique
    assert q.groupby("text")["doc_id"].min().loc[n["text"]].tolist() == n["doc_id"].tolist()


def test_no_benchmark_item_left(stages):
    items = pd.read_parquet(f"{DIR}/benchmark.parquet")["text"]
    assert not any(item in text for text in stages[2][1]["text"] for item in items)


def test_run_equals_stages(spark, stages):
    got = pipeline.run(spark, DIR).toPandas()
    key = ["doc_id", "shard", "slot"]
    assert sorted(got[key].itertuples(index=False)) == sorted(stages[4][1][key].itertuples(index=False))


def test_empty_table(spark):
    docs = spark.read.parquet(f"{DIR}/documents.parquet").limit(0)
    for _, stage in pipeline.STAGES:
        docs = stage(spark, docs, DIR)
        assert docs.count() == 0


def test_odd_rows_pass_every_stage(spark):
    """Null ids, repeated rows and columns with names used inside: nothing crashes, other columns come out as they went in."""
    from tests.llm.test_operators import CLASHES, ROWS, SCHEMA
    from pyspark.sql import functions as F

    extra = [c for c in CLASHES if c not in ("shard", "slot")]
    docs = spark.createDataFrame(ROWS + [(50, " ".join(f"v{i}" for i in range(70)), None, "a", 1), (None, " ".join(f"z{i}" for i in range(70)), None, None, 1)], SCHEMA).withColumns({c: F.lit(f"mine {c}") for c in extra})
    for name, stage in pipeline.STAGES:
        docs = stage(spark, docs, DIR)
        assert [c for c in docs.columns if c not in ("shard", "slot")] == [*COLUMNS, *extra]
        rows = docs.collect()
        assert all(r[c] == f"mine {c}" for r in rows for c in extra)
        docs = spark.createDataFrame(rows, docs.schema)
        if name != "mix" and name != "shard":
            assert {r["doc_id"] for r in rows} == {50, None}  # all others are short, or repeat themselves


def test_queries_are_registered():
    names = contract.queries()
    assert [sum(n.startswith(f"op{i}_") for n in names) for i in range(1, 11)] == [1] * 10 and "pipeline" in names


@pytest.mark.parametrize("name", ["op5_minhash", "op8_repeats", "op9_urls", "op10_quality"])
def test_queries_match_their_sql(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "pages", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{DIR}/{t}.parquet')")
    want = con.execute(contract.oracle_sql()[name]).df()
    got = contract.queries()[name](spark, DIR).toPandas()[list(want.columns)]
    by = want.columns[0]
    a, b = (x.sort_values(by).reset_index(drop=True).astype(object).where(x.sort_values(by).reset_index(drop=True).notna(), None) for x in (got, want))
    assert a.values.tolist() == b.values.tolist()
