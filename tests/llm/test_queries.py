"""The queries of the operators against their SQL."""

import duckdb
import pytest

from cocluster.llm.queries import QUERIES, SQL
from tests.test_entry import TABLES, plain

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from read_parquet('{SF}/{t}.parquet')")
    return con


@pytest.mark.parametrize("name", sorted(SQL))
def test_against_sql(spark, duck, name):
    df = QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(tuple(plain(r[c]) for c in cols) for r in df.collect())
    found = duck.execute(SQL[name])
    own = [d[0] for d in found.description]
    assert sorted(own) == cols
    assert got == sorted(tuple(plain(r[own.index(c)]) for c in cols) for r in found.fetchall())


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_runs(spark, name):
    assert QUERIES[name](spark, SF).count() > 0
