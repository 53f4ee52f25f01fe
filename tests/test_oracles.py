"""Every query with a twin against DuckDB on the smallest tables."""

import math
import os

import duckdb
import pandas as pd
import pytest

import __spark_entry__

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
TWINS = {k: v for k, v in __spark_entry__.oracle_sql().items() if not k[:3].rstrip("_")[2:].isdigit()}


def text(v) -> str:
    if v is None or v is pd.NA or v is pd.NaT or (isinstance(v, float) and math.isnan(v)):
        return "~"
    return f"{float(v):.6g}" if "float" in type(v).__name__ else str(v)


def rows(df) -> list[str]:
    return sorted("|".join(map(text, r)) for r in df[sorted(df.columns)].itertuples(index=False, name=None))


@pytest.fixture(scope="module")
def duck(sf_dir):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{os.path.join(sf_dir, t)}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(TWINS))
def test_twin(spark, sf_dir, duck, name):
    got, want = __spark_entry__.queries()[name](spark, sf_dir).toPandas(), duck.execute(TWINS[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)
