"""Every registered query against its DuckDB SQL, at the smallest scale."""

import math

import duckdb
import pytest

from pairlab.plans import registry

registry.load()
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(tiny):
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    return con


def norm(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else repr(v)
    if isinstance(v, (list, tuple)):
        return "[" + ",".join(map(norm, v)) + "]"
    if isinstance(v, dict):
        return "{" + ",".join(f"{norm(k)}:{norm(x)}" for k, x in v.items()) + "}"
    return str(v)


@pytest.mark.parametrize("name", [n for n in registry.QUERIES if n in registry.ORACLES])
def test_query_equals_oracle(spark, tiny, duck, name):
    df = registry.QUERIES[name](spark, tiny)
    want = duck.execute(registry.ORACLES[name])
    columns = [c[0] for c in want.description]
    assert sorted(columns) == sorted(df.columns)
    expected = sorted(tuple(norm(x) for x in row) for row in want.fetchall())
    got = sorted(tuple(norm(x) for x in row) for row in df.select(*columns).collect())
    assert got == expected


@pytest.mark.parametrize("name", [n for n in registry.QUERIES if n not in registry.ORACLES])
def test_query_without_oracle_runs(spark, tiny, name):
    df = registry.QUERIES[name](spark, tiny)
    assert df.columns and len(df.collect()) > 0
