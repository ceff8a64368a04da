"""Every query with an oracle: same columns, rows and values on the smallest table size that holds its vectors."""

import duckdb
import pytest

from spectra import catalog

SF = "/root/testdata/sf0.01"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def sql():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(catalog.oracle_sql()))
def test_query(spark, sql, name):
    got = catalog.queries()[name](spark, SF).toPandas()
    want = sql.sql(catalog.oracle_sql()[name]).df()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns and len(got) == len(want)
    rows = [sorted(map(str, df[columns].astype(object).where(df[columns].notna(), None).itertuples(index=False, name=None))) for df in (got, want)]
    assert rows[0] == rows[1]


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 1000
    assert set(catalog.oracle_sql()) <= set(__spark_entry__.queries())
