"""Every query with SQL against DuckDB, others for a stable schema."""

import math

import duckdb
import pytest

import __spark_entry__ as entry
from progression import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 6)
    if hasattr(v, "as_tuple"):
        return int(v) if v == int(v) else round(float(v), 6)
    return v


def table_of(rows, columns, order):
    at = [columns.index(c) for c in order]
    return sorted((tuple(plain(r[k]) for k in at) for r in rows), key=lambda r: tuple(map(str, r)))


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_query_equals_sql(name, spark, small, duck):
    df = registry.QUERIES[name](spark, small)
    found = duck.sql(registry.ORACLES[name])
    assert sorted(df.columns) == sorted(found.columns)
    order = sorted(df.columns)
    assert table_of(df.collect(), df.columns, order) == table_of(found.fetchall(), found.columns, order)


@pytest.mark.parametrize("name", ["fit_two_rounds", "fit_history", "simulate_rows", "pred_lr_action", "pred_model_lr_reach"])
def test_other_queries_give_rows(name, spark, small):
    assert registry.QUERIES[name](spark, small).count() > 0


def test_entry(spark):
    rows = entry.entry(spark).collect()
    assert {r.kind for r in rows} == {"emit", "wait", "move"}
    assert set(entry.oracle_sql()) <= set(entry.queries())
