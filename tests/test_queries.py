"""Driver queries against DuckDB on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from rulecast import queries as engine

QUICK = ["trig_eq_num", "trig_ne", "trig_in_text", "trig_timestamp", "join_ref", "join_value_gt", "join_parallel", "join_cyclic", "path_three", "any_two_independent", "rule_not", "atoms_order_document", "atoms_set_valued", "wl_comp", "wl_join", "large_document_invariance", "upd_notifications", "gc_dropped", "session_counts", "report_cube"]


@pytest.fixture(scope="module")
def db(tables):
    c = duckdb.connect()
    for f in os.listdir(tables):
        c.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{tables}/{f}'")
    return c


@pytest.mark.parametrize("name", QUICK)
def test_query(spark, tables, db, name):
    df = engine.queries()[name](spark, tables)
    got = [tuple(r) for r in df.collect()]
    o = db.execute(engine.oracle_sql()[name])
    at = [[d[0] for d in o.description].index(c) for c in df.columns]
    want = [tuple(r[i] for i in at) for r in o.fetchall()]
    key = lambda r: tuple((v is None, str(v)) for v in r)
    assert sorted(got, key=key) == sorted(want, key=key)


def test_every_query_has_sql():
    assert set(engine.queries()) == set(engine.oracle_sql())


def test_entry(spark):
    assert entry.entry(spark).columns == ["uri"]
    assert set(engine.queries()) <= set(entry.queries())
