"""Every query with SQL gives the same rows as that SQL in another engine; the others run."""

import decimal
import math

import duckdb
import pytest

import __spark_entry__ as entry
from sampled_analytics.workloads import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(v):
    if v is None or isinstance(v, float) and math.isnan(v):
        return "null"
    if isinstance(v, (float, decimal.Decimal)):
        return f"{float(v):.6g}"
    return str(v)


@pytest.fixture(scope="module")
def con(small):
    made = duckdb.connect()
    for t in TABLES:
        made.sql(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return made


@pytest.mark.parametrize("name", sorted(registry.queries()))
def test_query(spark, small, con, name):
    df = registry.queries()[name](spark, small)
    columns = sorted(df.columns)
    rows = sorted(tuple(map(plain, r)) for r in df.select(*columns).collect())
    if sql := registry.oracles().get(name):
        other = con.sql(f"SELECT {', '.join(columns)} FROM ({sql})").fetchall()
        assert rows == sorted(tuple(map(plain, r)) for r in other)
    else:
        assert rows


def test_entry(spark):
    assert entry.entry(spark).columns == ["n_name", "revenue", "n"]
    assert set(entry.oracle_sql()) <= set(entry.queries())
