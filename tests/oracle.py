"""Compares a registered query with its SQL in DuckDB."""

from __future__ import annotations

import os

import duckdb
import pandas as pd

DATA = "/root/testdata/sf0.001"


def _norm(v):
    if hasattr(v, "item"):
        v = v.item()
    if v is None or (not isinstance(v, (list, dict, str)) and pd.isna(v)):
        return None
    if isinstance(v, float) and v.is_integer():
        return int(v)
    return str(pd.Timestamp(v)) if hasattr(v, "year") else v


def rows(df: pd.DataFrame) -> list[str]:
    return sorted(repr(tuple(_norm(v) for v in r)) for r in df[sorted(df.columns)].itertuples(index=False, name=None))


def expected(sql: str, sf_dir: str = DATA) -> pd.DataFrame:
    c = duckdb.connect()
    for t in os.listdir(sf_dir):
        c.execute(f"create view {t[:-8]} as select * from '{sf_dir}/{t}'")
    return c.execute(sql).df()


def assert_same(spark, name: str, queries: dict, oracles: dict, sf_dir: str = DATA) -> None:
    got, want = queries[name](spark, sf_dir).toPandas(), expected(oracles[name], sf_dir)
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)
