"""Every query with SQL against DuckDB on the smallest tables; the others must run."""

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as engine
from blockfill import queries as library
from blockfill.sources.tables import TABLES

SF = "/root/testdata/sf0.001"


def normal(df):
    df = df[sorted(df.columns)].copy()
    for c in df.columns:
        known = df[c].dropna()
        if pd.api.types.is_numeric_dtype(df[c]) or len(known) and not isinstance(known.iloc[0], str):
            df[c] = df[c].astype(float)
    return df.sort_values(list(df.columns)).reset_index(drop=True)


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(library.ORACLES))
def test_same_as_sql(spark, duck, name):
    a, b = normal(library.QUERIES[name](spark, SF).toPandas()), normal(duck.execute(library.ORACLES[name]).df())
    pd.testing.assert_frame_equal(a, b, check_dtype=False, rtol=1e-6, atol=1e-6)


@pytest.mark.parametrize("name", ["recover_nation_auto", "recover_table_function", "recover_reference_series", "bayes_mixture_fill", "sign_vector_candidate", "cd_truncated_error_by_k"])
def test_runs(spark, name):
    assert library.QUERIES[name](spark, SF).count() > 0


def test_entry(spark):
    assert engine.entry(spark).count() > 0
    assert set(engine.oracle_sql()) <= set(engine.queries())
