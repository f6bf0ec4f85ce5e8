"""Every query that has SQL, against DuckDB, on the smallest tables."""

import math

import duckdb
import pytest

import __spark_entry__ as entry
from roadstate.plans import catalog

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows(frame, cols):
    def one(x):
        if x is None or str(x) in ("<NA>", "NaT", "nan"):
            return "null"
        return repr(round(float(x), 5) + 0.0) if isinstance(x, (int, float)) or hasattr(x, "dtype") and x.dtype.kind in "iuf" else str(x)

    return sorted(tuple(one(x) for x in r) for r in frame[cols].astype(object).itertuples(index=False))


@pytest.mark.parametrize("name", sorted(catalog.ORACLES))
def test_query_matches_sql(spark, sf, name):
    got = catalog.QUERIES[name](spark, sf).toPandas()
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = c.sql(catalog.ORACLES[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    a, b = rows(got, cols), rows(want, cols)
    assert len(a) == len(b)
    for x, y in zip(a, b):
        assert x == y or all(u == v or math.isclose(float(u), float(v), abs_tol=2e-4) for u, v in zip(x, y) if "null" not in (u, v))


def test_entry_has_every_key():
    assert set(entry.oracle_sql()) <= set(entry.queries())
