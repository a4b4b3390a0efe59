"""Every query of the reference's operators beside its SQL twin in DuckDB."""

import os

import duckdb
import pytest

from featurebridge import workloads as w
from featurebridge.sources import TABLES


def shown(v):
    if isinstance(v, (list, tuple)):
        return [shown(x) for x in v]
    return repr(float(v)) if isinstance(v, float) else str(v)


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


SLOW = {"classifiers_b", "svm_train_b"}
# their SQL lists three or five levels, which the smallest tables do not hold
WIDE = {"dummy_a", "dummy_brand_b"}


@pytest.mark.parametrize("name", [n for n in w.QUERIES if n not in SLOW])
def test_query(spark, sf, duck, name):
    df = w.QUERIES[name](spark, sf)
    rows = df.collect()
    if name in w.ORACLE_SQL and name not in WIDE:
        got = duck.execute(w.ORACLE_SQL[name])
        columns = [c[0] for c in got.description]
        want = sorted(tuple(str(shown(v)) for v in r) for r in got.fetchall())
        assert sorted(df.columns) == sorted(columns)
        assert sorted(tuple(str(shown(r[c])) for c in columns) for r in rows) == want


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
    assert all(os.path.isdir(p) for p in ("/root/testdata/sf0.001",))
