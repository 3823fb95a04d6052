"""Registered queries against DuckDB at the smallest scale, and the entry point."""

import math
import os

import duckdb
import pytest

import __spark_entry__ as entry
from hgsketch import queries, relational

SLOW = {"skeleton_degree_floor_w03", "skeleton_degree_floor_w08", "sparsifier_comparison_w06", "forest_distributed_w07", "connected_w07", "sampler_failures_w06", "sketch_costs", "sparsifier_w13_ok"}


def normal(frame, columns):
    def one(x):
        if x is None or str(x) in ("<NA>", "NaT") or (isinstance(x, float) and math.isnan(x)):
            return "null"
        return str(float(x)) if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x)

    return sorted(tuple(one(x) for x in r) for r in frame[columns].astype(object).itertuples(index=False))


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for f in os.listdir(sf):
        c.sql(f"create view {f.split('.')[0]} as select * from '{sf}/{f}'")
    return c


# at this scale the trade graphs are not complete or not connected: closed forms hold from scale 0.01 on
ELSEWHERE = {"vertex_conn_tester_w06", "edge_connectivity_ge_w06", "sparsifier_w13_ok"}


@pytest.mark.parametrize("name", sorted((set(queries.ORACLES) | set(relational.ORACLES)) - SLOW - ELSEWHERE))
def test_query(spark, sf, duck, name):
    got = {**queries.QUERIES, **relational.QUERIES}[name](spark, sf).toPandas()
    want = duck.sql({**queries.ORACLES, **relational.ORACLES}[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert normal(got, sorted(got.columns)) == normal(want, sorted(got.columns))
    spark.catalog.clearCache()


def test_entry(spark):
    assert entry.entry(spark).count() == 242
    assert set(entry.oracle_sql()) <= set(entry.queries())
