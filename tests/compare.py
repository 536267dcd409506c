"""Run a query and its SQL twin on the same tables and compare the rows."""

import duckdb
import pandas as pd

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


def canonical(df: pd.DataFrame) -> pd.DataFrame:
    df = df[sorted(df.columns)].copy()
    for k in df.columns:
        if df[k].isna().any() and all(isinstance(x, (int, float)) and not isinstance(x, bool) for x in df[k].dropna()):
            df[k] = df[k].astype("float64")  # numbers beside nulls, whatever holds them
        kind = str(df[k].dtype).lower()
        df[k] = df[k].round(5) + 0.0 if "float" in kind else df[k] if "int" in kind or kind == "bool" else df[k].astype(str)
    return df.sort_values(list(df.columns)).reset_index(drop=True)


def same(spark_df, sql, connection):
    a, b = canonical(spark_df.toPandas()), canonical(connection.sql(sql).df())
    assert list(a.columns) == list(b.columns)
    assert len(a) == len(b)
    for k in a.columns:
        same_null = a[k].isna().values & b[k].isna().values
        assert ((a[k].values == b[k].values) | same_null).all(), k
