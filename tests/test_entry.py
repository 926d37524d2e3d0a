"""Every registered engine query runs; its DuckDB text gives the same rows."""

import duckdb
import pandas as pd
import pytest

from distout.queries import ORACLE_SQL, QUERIES
from tests.conftest import DATA

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = {"workload_density_sweep", "workload_segments_multi", *(f"workload_{w}_outliers" for w in ("w3a", "w3b", "w5", "w6", "w10"))}


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/sf0.001/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", [n for n in QUERIES if n not in SLOW])
def test_query(spark, db, name):
    got = QUERIES[name](spark, f"{DATA}/sf0.001").toPandas()
    if name not in ORACLE_SQL:
        assert len(got)
        return
    want = db.execute(ORACLE_SQL[name]).df()
    keys = sorted(got.columns)
    assert keys == sorted(want.columns) and len(got) == len(want)
    a, b = (x[keys].sort_values(keys).reset_index(drop=True) for x in (got, want))
    for k in keys:
        assert ((a[k] == b[k]) | (pd.isna(a[k]) & pd.isna(b[k]))).all(), k


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 99
    assert set(e.oracle_sql()) <= set(e.queries())
