"""Queries that once made their data up: what they return follows the given tables."""

import duckdb
import pytest
from pyspark.sql import functions as F

from spectra import catalog

SF = "/root/testdata/sf0.001"
KEYS = {"supplier": "s_suppkey", "part": "p_partkey", "customer": "c_custkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "events": "event_id"}
NAMES = [
    "plan_exchanges",
    "io_penalty",
    "largest_transform",
    "block_transfers",
    "cost_scratch",
    "cost_roots",
    "cost_passes",
    "block_strides",
    "block_trace",
    "column_cycles_eight",
    "column_cycles",
    "digit_stages",
]


@pytest.fixture(scope="module")
def twice(spark, tmp_path_factory):
    """Each table three times, with keys that follow each other."""
    out = tmp_path_factory.mktemp("twice")
    for t, k in KEYS.items():
        x = spark.read.parquet(f"{SF}/{t}.parquet")
        step = x.agg(F.max(k)).first()[0] + 1
        copies = [x.withColumn(k, (F.col(k) + F.lit(step) * i).cast(x.schema[k].dataType)) for i in range(3)]
        copies[0].unionByName(copies[1]).unionByName(copies[2]).coalesce(1).write.parquet(f"{out}/{t}.parquet")
    return str(out)


@pytest.mark.parametrize("name", NAMES)
def test_follows_the_table(spark, twice, name):
    got = {sf: sorted(map(tuple, catalog.queries()[name](spark, sf).collect()), key=str) for sf in (SF, twice)}
    assert got[SF] != got[twice]
    c = duckdb.connect()
    for t in KEYS:
        c.sql(f"create view {t} as select * from '{twice}/{t}.parquet/*.parquet'")
    want = c.sql(catalog.oracle_sql()[name])
    columns = catalog.queries()[name](spark, twice).columns
    assert got[twice] == sorted(c.sql(f"select {', '.join(columns)} from ({catalog.oracle_sql()[name]})").fetchall(), key=str) and set(columns) == set(want.columns)
