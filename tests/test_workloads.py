"""Every workload with SQL equals DuckDB on the smallest tables."""

import math
import os

import duckdb
import pytest

from traceflow import workloads

DIR = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{DIR}/{t}.parquet')")
    return c


def rows(names, got):
    order = sorted(range(len(names)), key=lambda i: names[i])
    plain = [tuple(None if r[i] is None or r[i] != r[i] else round(float(r[i]), 6) if isinstance(r[i], (int, float)) and not isinstance(r[i], bool) else str(r[i]) for i in order) for r in got]
    return [names[i] for i in order], sorted(plain, key=repr)


@pytest.mark.skipif(not os.path.isdir(DIR), reason="no tables")
@pytest.mark.parametrize("name", sorted(workloads.ORACLE_SQL))
def test_equals_sql(spark, con, name):
    df = workloads.QUERIES[name](spark, DIR)
    got = rows(df.columns, df.collect())
    cur = con.execute(workloads.ORACLE_SQL[name])
    want = rows([d[0] for d in cur.description], cur.fetchall())
    assert got[0] == want[0]
    assert len(got[1]) == len(want[1])
    for a, b in zip(got[1], want[1], strict=True):
        assert all(x == y or (isinstance(x, float) and isinstance(y, float) and math.isclose(x, y, rel_tol=1e-9, abs_tol=1e-5)) for x, y in zip(a, b, strict=True)), (a, b)


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.01"), reason="no tables")
def test_nested_split_of_all_circuits(spark):
    assert workloads.QUERIES["nested_split_all"](spark, "/root/testdata/sf0.01").count() == 750


@pytest.mark.skipif(not os.path.isdir(DIR), reason="no tables")
@pytest.mark.parametrize("name", ["glide_span", "keyed_glide_span"])
def test_span_windows_where_times_repeat(spark, tmp_path, name):
    """Three records of each time, as in copies with shifted keys: each record still has its own row."""
    duckdb.sql(f"COPY (SELECT event_id * 3 + i AS event_id, ts, user_id, event_type, value, props FROM read_parquet('{DIR}/events.parquet'), range(3) r(i)) TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    c = duckdb.connect()
    c.execute(f"CREATE VIEW events AS SELECT * FROM read_parquet('{tmp_path}/events.parquet')")
    df = workloads.QUERIES[name](spark, str(tmp_path))
    cur = c.execute(workloads.ORACLE_SQL[name])
    assert rows(df.columns, df.collect()) == rows([d[0] for d in cur.description], cur.fetchall())
