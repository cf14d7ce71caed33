"""Registered queries against their SQL, on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry
from seqsig.plans import checks as Q

NAMES = sorted(n for n in Q.ORACLE if not n.startswith("scan_"))


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for n in Q.NAMES:
        c.execute(f"CREATE VIEW {n} AS SELECT * FROM '{sf}/{n}.parquet'")
    return c


def rows(df, cols):
    clean = lambda v: None if v is None or v != v else int(v) if isinstance(v, float) and v == int(v) else v
    return sorted(str(tuple(clean(x) if x is not None and str(x) not in ("<NA>", "NaT") else None for x in r)) for r in df[cols].astype(object).itertuples(index=False, name=None))


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, sf, duck, name):
    got, want = entry.queries()[name](spark, sf).toPandas(), duck.sql(Q.ORACLE[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    cols = sorted(want.columns)
    assert rows(got, cols) == rows(want, cols)


def test_entry(spark):
    assert entry.entry(spark).count() > 0
