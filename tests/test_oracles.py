"""Every query with SQL gives DuckDB's rows on sf0.01; the others give rows."""

import math
import os

import duckdb
import pytest

import evenload.queries  # noqa: F401
from evenload.registry import QUERIES, SQL


@pytest.fixture(scope="session")
def duck(sf01):
    con = duckdb.connect()
    for f in os.listdir(sf01):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{sf01}/{f}'")
    return con


def plain(rows):
    out = []
    for row in rows:
        out.append(tuple(round(v, 5) if isinstance(v, float) and not math.isnan(v) else str(v.replace(tzinfo=None)) if hasattr(v, "tzinfo") else v for v in row))
    return sorted(out, key=repr)


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, duck, sf01, name):
    df = QUERIES[name](spark, sf01)
    columns = sorted(df.columns)
    got = plain(tuple(r) for r in df.select(*[f"`{c}`" for c in columns]).collect())
    assert got
    if name in SQL:
        rel = duck.execute(SQL[name])
        names = [d[0] for d in rel.description]
        assert sorted(names) == columns
        at = [names.index(c) for c in columns]
        assert got == plain(tuple(r[k] for k in at) for r in rel.fetchall())
