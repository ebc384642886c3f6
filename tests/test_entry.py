"""The driver's contract: names, columns and values of a few queries against their oracles."""

import duckdb
import pytest

import __spark_entry__ as E
from probagg import catalogue

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
SF = "/root/testdata/sf0.001"


def test_entry(spark):
    assert E.entry(spark).count() == 2


def test_every_oracle_has_a_query():
    assert set(E.oracle_sql()) <= set(E.queries()) and len(catalogue.oracle_sql()) > 70


@pytest.fixture(scope="module")
def con():
    con = duckdb.connect()
    for t in TABLES.split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(catalogue.oracle_sql()))
def test_oracle(spark, con, name):
    got = catalogue.queries()[name](spark, SF)
    cols = sorted(got.columns)
    want = con.sql(catalogue.oracle_sql()[name]).df()
    assert cols == sorted(want.columns)
    key = lambda r: tuple(str(round(x, 5) + 0.0 if isinstance(x, float) else x) for x in r)
    a = sorted(key([None if v is None else v for v in r]) for r in got.select(*cols).collect())
    b = sorted(key([None if v != v else v for v in r]) for r in want[cols].astype(object).itertuples(index=False))
    assert len(a) == len(b) and a == b
