"""Every registered query against the SQL it must equal, on the smallest tables."""

import duckdb
import pandas as pd
import pytest

from schemahist import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as from '{sf}/{t}.parquet'")
    return con


def rows(df: pd.DataFrame, columns) -> list[tuple]:
    df = df.convert_dtypes()
    return sorted(tuple("" if v is pd.NA or v is None else str(v) for v in r) for r in df[columns].astype(object).itertuples(index=False))


@pytest.mark.parametrize("name", list(registry.ORACLES))
def test_equals_sql(spark, sf, duck, name):
    got = registry.QUERIES[name](spark, sf).toPandas()
    want = duck.sql(registry.ORACLES[name]).df()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns
    assert rows(got, columns) == rows(want, columns)


@pytest.mark.parametrize("name", [n for n in registry.QUERIES if n not in registry.ORACLES])
def test_runs(spark, sf, name):
    assert registry.QUERIES[name](spark, sf).count() > 0


@pytest.mark.parametrize("name", ["w18", "w18_one_year", "w19", "w19_allpairs", "w19_or_rule", "m_many_tables", "m_many_tables_ms", "w17_rewrite_latency", "pair_plan", "registry"])
def test_reads_a_given_table(spark, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist"):
        registry.QUERIES[name](spark, "/nowhere").collect()


def test_every_oracle_has_a_query():
    assert set(registry.ORACLES) <= set(registry.QUERIES)
