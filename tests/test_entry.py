"""The driver's contract: entry runs, every query has a callable, SQL names are queries, and a few results match DuckDB."""

import duckdb
import pytest

import __spark_entry__ as entry

DIR = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_names():
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and len(q) > 130 and all(callable(f) for f in q.values())


def test_entry_runs(spark):
    assert entry.entry(spark).count() > 0


@pytest.mark.parametrize("name", ["unit_stats", "wb_bigram", "colloc_strength", "accuracy_text", "ambiguity_histogram", "join_star", "win_rank_forms", "fn_array", "stream_session", "ablation_grid"])
def test_against_duckdb(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DIR}/{t}.parquet'")
    want = con.sql(entry.oracle_sql()[name])
    got = entry.queries()[name](spark, DIR)
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    key = lambda r: tuple(str(x) for x in r)
    a = sorted((tuple(r[c] for c in cols) for r in got.collect()), key=key)
    b = sorted((tuple(r) for r in want.project(", ".join(f'"{c}"' for c in cols)).fetchall()), key=key)
    assert a == b


def test_thai_spelling_reads_a_table(spark):
    got = entry.queries()["thai_spelling"](spark, DIR)
    assert "documents.parquet" in " ".join(got.inputFiles()) or "words_test" in " ".join(got.inputFiles())
    test_against_duckdb(spark, "thai_spelling")
