"""Registered queries against their SQL on the smallest tables: one of each family; the driver runs them all."""

import math

import pytest

import __spark_entry__ as entry
from structpack.operators import relational
from structpack.workloads import core_queries, explore, star_queries

SLOW = {"ingest_report", "boundaries_by_bucket_star", "gini_total", "ingest_tree_slots_star", "ingest_tree_sampled_star", "ingest_tree_star", "ingest_even_sorted_star", "ingest_range_sorted_star"}
NAMES = [n for m in (core_queries, star_queries, relational) for n in m.SQL if n not in SLOW and "_api_" not in n]
NAMES += [n for i, n in enumerate(explore.SQL) if i % 3 == 0]


def plain(rows, columns):
    def one(x):
        if x is None or isinstance(x, float) and math.isnan(x):
            return "null"
        if isinstance(x, float):
            return f"{x:.6g}" if not x.is_integer() else str(int(x))
        return str(x)

    at = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(tuple(one(r[i]) for i in at) for r in rows)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, sf, duck, name):
    df = entry.queries()[name](spark, sf)
    got = df.collect()
    want = duck.execute(entry.oracle_sql()[name])
    columns = [c[0] for c in want.description]
    assert sorted(df.columns) == sorted(columns)
    assert plain(got, df.columns) == plain(want.fetchall(), columns)


def test_every_sql_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) > 150


def test_entry_runs(spark):
    rows = entry.entry(spark).collect()
    assert len(rows) >= 10 and sum(r["rows"] for r in rows) == 8500
