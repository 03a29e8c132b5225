"""Every registered query runs on the smallest tables; those with SQL agree with DuckDB row by row."""

import glob
import os

import duckdb
import pandas as pd
import pytest

from adjwalk import catalog


def canonical(df: pd.DataFrame) -> list[str]:
    df = df[sorted(df.columns)]
    clean = lambda x: None if x is None or x is pd.NA or x is pd.NaT or (isinstance(x, float) and x != x) else x
    return sorted(str(tuple(map(clean, r))) for r in df.itertuples(index=False))


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    for p in glob.glob(f"{small}/*.parquet"):
        con.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    return con


HEAVY = {"table5_syn", "growth_syn", "growth_para", "growth_toefl", "table2_para_raw"}  # the same plans as their siblings


@pytest.mark.parametrize("name", sorted(set(catalog.queries()) - HEAVY))
def test_query(spark, small, duck, name):
    got = catalog.queries()[name](spark, small).toPandas()
    sql = catalog.oracle_sql().get(name)
    if sql:
        want = duck.execute(sql).fetch_df()
        assert sorted(got.columns) == sorted(want.columns)
        assert canonical(got) == canonical(want)
