"""Every registered query against its SQL twin on the smallest tables."""

import math

import duckdb
import pytest

from capmatch import workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def db(small):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else float(f"{v:.9g}")
    return str(v).replace("+00:00", "") if hasattr(v, "isoformat") else v


@pytest.mark.parametrize("name", sorted(workloads.queries()))
def test_query(spark, small, db, name):
    df = workloads.queries()[name](spark, small)
    columns = sorted(df.columns)
    got = sorted(str([plain(r[c]) for c in columns]) for r in df.collect())
    text = workloads.oracle_sql().get(name)
    if text is None:
        return
    cur = db.execute(text)
    names = [c[0] for c in cur.description]
    assert sorted(names) == columns
    assert got == sorted(str([plain(r[names.index(c)]) for c in columns]) for r in cur.fetchall())
