"""Queries against SQL over the same tables."""

import duckdb
import pytest

from snaplane import queries as q

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
SLOW = {"pagerank_sequential", "scc_reach", "bfs4_sequential", "pagerank_scatter_gather"}


@pytest.fixture(scope="module")
def db(small):
    con = duckdb.connect()
    for t in TABLES.split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return con


def plain(x):
    return tuple(x) if isinstance(x, list) else x


@pytest.mark.parametrize("name", [n for n in q.ORACLES if n not in SLOW])
def test_query_equals_sql(spark, db, small, name):
    df = q.QUERIES[name](spark, small)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    found = db.execute(q.ORACLES[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == cols
    want = sorted((tuple(plain(r[names.index(c)]) for c in cols) for r in found.fetchall()), key=repr)
    assert got == want


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 20
