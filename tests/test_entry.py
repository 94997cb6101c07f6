"""The driver's contract on the smallest tables: oracles for a part of the queries, names for all."""

from __future__ import annotations

import glob
import os

import duckdb
import pytest

import __spark_entry__ as contract
from ballast.plans import oracles, workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["join_local_first_refuse", "join_relocate_two_step", "join_full", "join_anti", "join_chain", "assign_largest_first", "relocate_loads", "retain_stop", "model_skew_sweep", "model_crossover", "sigma_static", "w1_static_sweep", "asof_events", "events_load_session"]


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        path = f"{sf}/{t}.parquet"
        c.sql(f"create view {t} as select * from '{path + '/*.parquet' if os.path.isdir(path) and glob.glob(path + '/*') else path}'")
    return c


def _key(rows, names, order):
    at = [names.index(c) for c in order]
    show = lambda v: round(v, 6) if isinstance(v, float) else v
    return sorted(repr([show(r[i]) for i in at]) for r in rows)


@pytest.mark.parametrize("name", SOME)
def test_oracle(spark, sf, duck, name):
    df, sql = contract.queries()[name](spark, sf), duck.sql(contract.oracle_sql()[name])
    assert sorted(df.columns) == sorted(sql.columns)
    order = sorted(df.columns)
    assert _key([tuple(r) for r in df.collect()], df.columns, order) == _key(sql.fetchall(), sql.columns, order)


def test_names():
    assert set(oracles.ORACLES) <= set(workloads.QUERIES)
    assert set(contract.oracle_sql()) <= set(contract.queries())


def test_entry(spark):
    rows = contract.entry(spark).collect()
    assert len(rows) == 5 and sum(r["n"] for r in rows) == 6000
