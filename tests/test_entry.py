import os
import shutil
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry_module

HERE = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_names_of_queries_and_sql_agree():
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())


def test_entry_works_without_the_corpus_folders(tmp_path):
    for name in ("crowdgraph", "__spark_entry__.py"):
        src, to = f"{HERE}/{name}", f"{tmp_path}/{name}"
        shutil.copytree(src, to, ignore=shutil.ignore_patterns("llm", "__pycache__")) if os.path.isdir(src) else shutil.copy(src, to)
    out = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); assert 'edges' in q and 'pipeline' not in q; print(len(q))"], cwd=tmp_path, capture_output=True, text=True, env={**os.environ, "PYTHONPATH": str(tmp_path)})
    assert out.returncode == 0, out.stderr


def test_entry_gives_rows(spark):
    assert entry_module.entry(spark).count() > 0


@pytest.mark.parametrize("name", ["edges", "merge_probability", "separation", "pair_scores", "first_people", "scc_vendors", "representatives", "star_entity_revenue", "scc_toy4", "queue_advance", "block_pairs", "history_at_round"])
def test_query_equals_its_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    want = con.sql(entry_module.oracle_sql()[name])
    df = entry_module.queries()[name](spark, SF)
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    key = lambda rows: sorted(map(repr, rows))
    at = [want.columns.index(c) for c in cols]
    assert key([tuple(r) for r in df.select(cols).collect()]) == key([tuple(r[i] for i in at) for r in want.fetchall()])


def test_worked_example_in_every_four_customers(spark):
    ids = {r.record_id: r.cluster_id for r in entry_module.queries()["scc_toy4"](spark, SF).collect()}
    assert len(ids) == spark.read.parquet(f"{SF}/customer.parquet").count()
    full = [k for k in ids if k % 4 == 0 and all(k + j in ids for j in range(4))]
    assert full and all([ids[k + j] for j in range(4)] == [k, k, k, k + 3] for k in full)
