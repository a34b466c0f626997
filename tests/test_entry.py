"""The driver contract, and a sample of queries against their SQL."""

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ["chunk_cover", "chunk_waste", "lexical_lds", "rank_ties_avg", "select_by_domain", "synth_mixed", "layout_gaps", "half_linking", "ppl_full", "many_shot", "join_asof", "event_sessions"]


def plain(x):
    return float(f"{x:.9g}") if isinstance(x, float) else x


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got = entry.queries()[name](spark, sf)
    cols = sorted(got.columns)
    want = con.execute(f"SELECT {', '.join(cols)} FROM ({entry.oracle_sql()[name]})").fetchall()
    rows = [tuple(plain(x) for x in r) for r in got.select(*cols).collect()]
    assert sorted(map(repr, rows)) == sorted(repr(tuple(plain(x) for x in r)) for r in want) and rows


def test_entry_runs(spark):
    assert entry.entry(spark).count() > 0


def test_oracles_belong_to_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries())
