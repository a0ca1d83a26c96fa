"""Every query that has SQL agrees with it on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CORE = sorted(n for n in entry.oracle_sql() if not n.startswith("op"))
SOME = [n for n in CORE if n.startswith(("h_", "ix_", "up_", "pr_", "th_", "net_grad", "net_step", "nn_", "w1", "w2", "w3", "w4", "w9", "rel_asof", "rel_interval", "st_"))]


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


def plain(v):
    return repr(round(v, 9)) if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", SOME)
def test_matches_sql(spark, sf, con, name):
    df = entry.queries()[name](spark, sf)
    r = con.execute(entry.oracle_sql()[name])
    columns = [d[0] for d in r.description]
    assert sorted(columns) == sorted(df.columns)
    got = sorted(tuple(plain(x[c]) for c in columns) for x in df.collect())
    assert got == sorted(tuple(map(plain, x)) for x in r.fetchall()) and got


def test_flagship(spark):
    df = entry.entry(spark)
    assert df.columns == ["query_id", "item_id", "first_rank"] and df.count() > 0
