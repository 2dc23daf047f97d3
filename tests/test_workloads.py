"""Every workload against DuckDB on the same tables, and the pinned values."""

import duckdb
import pandas as pd
import pytest

from blocktrail import surface, workloads
from tests.conftest import SMALL

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
assert surface


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    return c


def rows(df: pd.DataFrame) -> list[tuple]:
    df = df[sorted(df.columns)]

    def text(v):
        if v is None or v is pd.NaT or v is pd.NA or (isinstance(v, float) and v != v):
            return "null"
        if isinstance(v, bool):
            return str(v)
        return repr(round(float(v), 6)) if isinstance(v, (int, float)) or hasattr(v, "dtype") else str(v)

    return sorted(tuple(text(v) for v in r) for r in df.itertuples(index=False))


@pytest.mark.parametrize("name", sorted(workloads.SQL))
def test_against_duckdb(spark, duck, name):
    got, want = workloads.QUERIES[name](spark, SMALL).toPandas(), duck.sql(workloads.SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


@pytest.mark.parametrize("name", sorted(set(workloads.QUERIES) - set(workloads.SQL)))
def test_without_sql(spark, name):
    assert workloads.QUERIES[name](spark, SMALL).count() > 0


def test_bloom_rule_never_visits_more(spark):
    means = {r.rule: r["mean"] for r in workloads.QUERIES["node_access_cost"](spark, SMALL).collect()}
    assert means["bloom"] <= means["frontier"]
