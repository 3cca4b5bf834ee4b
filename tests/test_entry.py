import math

import duckdb
import pytest

import __spark_entry__ as entry
from tuplerank import queries as core

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def plain(rows):
    def value(v):
        if v is None or isinstance(v, float) and math.isnan(v):
            return "-"
        return str(int(v)) if isinstance(v, (int, float)) and v == int(v) else str(v)

    return sorted([value(v) for v in r] for r in rows)


def test_flagship(spark):
    first = entry.entry(spark).orderBy("rank").first()
    assert tuple(first) == (1, 53, 18, 37, 1032896)


def test_contract():
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and set(core.queries()) <= set(q)


@pytest.mark.parametrize("name", sorted(core.oracle_sql()))
def test_query_equals_sql(spark, sf, con, name):
    df = core.queries()[name](spark, sf)
    cols = sorted(df.columns)
    rel = con.sql(core.oracle_sql()[name])
    assert cols == sorted(rel.columns)
    want = rel.select(*[duckdb.ColumnExpression(c) for c in cols]).fetchall()
    assert plain(df.select(*cols).collect()) == plain(want)


@pytest.mark.parametrize("name", sorted(set(core.queries()) - set(core.oracle_sql())))
def test_rows_only(spark, sf, name):
    assert core.queries()[name](spark, sf).count() > 0
