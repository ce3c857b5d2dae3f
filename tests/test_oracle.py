"""Queries against their SQL on the smallest tables, and plans that should have one exchange by taxi."""

import glob
import os

import duckdb
import pandas as pd
import pytest
from offmeter.operators import metering
from offmeter.plans import method_queries, operator_queries  # noqa: F401
from offmeter.sources import carriers

from .conftest import SMALL

SLOW = {"exp_ccdf_eps", "exp_ccdf_gamma"}
NAMES = [n for n in method_queries.ORACLES if n not in SLOW]


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    for f in glob.glob(f"{SMALL}/*.parquet"):
        c.sql(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


def rows(frame):
    value = lambda v: None if v is None or v is pd.NaT or v is pd.NA or v != v else str(v) if isinstance(v, str) else round(float(v), 6) + 0.0
    return sorted(repr(tuple(value(v) for v in r)) for r in frame[sorted(frame.columns)].itertuples(index=False, name=None))


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, db, name):
    got, want = method_queries.QUERIES[name](spark, SMALL).toPandas(), db.sql(method_queries.ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_one_exchange(spark):
    trace, meter = carriers.interval_trace(spark, SMALL), carriers.interval_meter(spark, SMALL)
    text = plan(metering.longest_offmeter_run(metering.unmetered_trajectories(trace, meter, "keep", 1800)))
    assert text.count("Exchange hashpartitioning(taxi_id") == 1 and "BatchEvalPython" not in text and "CartesianProduct" not in text


def test_pushdown(spark):
    text = plan(method_queries.QUERIES["select_prune"](spark, SMALL))
    assert "ReadSchema: struct<event_id:bigint,user_id:bigint>" in text
    assert "PushedFilters: [IsNotNull(value), GreaterThan(value,50" in plan(method_queries.QUERIES["scan_parquet"](spark, SMALL))


def test_entry_and_names():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
