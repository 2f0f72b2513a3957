"""Every registered query with SQL against DuckDB at the smallest size."""

import datetime
import os

import duckdb
import pytest

from valuelink import queries_ops as Q

#: Reports of measured time: bench.py runs them.
TIMED = {"measured_speedup", "measured_scaling", "measured_tolerance"}


@pytest.fixture(scope="module")
def con(data):
    c = duckdb.connect()
    for t in os.listdir(data):
        c.execute(f"create view {t.split('.')[0]} as select * from '{data}/{t}'")
    return c


def plain(v):
    if isinstance(v, float):
        return None if v != v else round(v, 9)
    return str(v) if isinstance(v, (datetime.date, datetime.datetime)) else v


@pytest.mark.parametrize("name", sorted(Q.ORACLE_SQL))
def test_against_sql(spark, data, con, name):
    df = Q.QUERIES[name](spark, data)
    rel = con.sql(Q.ORACLE_SQL[name])
    columns = sorted(df.columns)
    assert columns == sorted(rel.columns)
    at = [rel.columns.index(c) for c in columns]
    ours = sorted(repr(tuple(plain(r[c]) for c in columns)) for r in df.collect())
    assert ours == sorted(repr(tuple(plain(r[i]) for i in at)) for r in rel.fetchall())


def test_every_query_without_sql_has_rows(spark, data):
    for name in set(Q.QUERIES) - set(Q.ORACLE_SQL) - TIMED:
        assert Q.QUERIES[name](spark, data).count() > 0, name


def test_profiled_hints_keep_the_declared_keys(spark, data):
    from valuelink.operators.hints import GOLD_KEYS

    found = {tuple(r)[:4] for r in Q.QUERIES["fk_hints_profiled"](spark, data).collect()}
    assert len(found & set(GOLD_KEYS)) >= 7


def test_sketches_and_samples_miss_nothing(spark, data):
    """The approximate baselines hold nearly all inclusions; a sample never loses one."""
    exact = {(f"{r.dep_table}.{r.dep_col}", f"{r.ref_table}.{r.ref_col}") for r in Q.QUERIES["ind_all"](spark, data).collect()}
    assert exact <= {(r.dep, r.ref) for r in Q.QUERIES["base_sample"](spark, data).collect()}
    assert len(exact & {(r.dep, r.ref) for r in Q.QUERIES["base_sketch_all"](spark, data).collect()}) >= 0.95 * len(exact)
