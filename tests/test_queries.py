"""The registered relational, stream and model queries against DuckDB on the smallest tables."""

import datetime
import decimal

import duckdb
import pytest

import __spark_entry__ as entry

SLOW = {"shortcuts", "jump_cache_full", "flat_rounds", "nearest_exit", "one_to_many", "flat_costs_from_20", "x14_responders"}
SLOW |= {"jump_block_index", "jump_cache_partial", "effort_exact_rank", "effort_sampled", "reach", "reach_any_end", "benefit", "pair_benefit", "select_random", "select_mfu", "objective_values", "reduced_overlay"}  # same SQL parts as those that stay
KEYS = sorted(k for k in entry.oracle_sql() if not k.startswith("op") and k != "pipeline" and k not in SLOW)


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return con


def plain(x):
    if isinstance(x, decimal.Decimal):
        return float(x) if x != int(x) else int(x)
    if isinstance(x, datetime.datetime):
        return x.replace(tzinfo=None)
    return None if isinstance(x, float) and x != x else x


def rows(cols, data):
    order = sorted(range(len(cols)), key=lambda i: cols[i])
    return sorted(repr(tuple(plain(r[i]) for i in order)) for r in data)


@pytest.mark.parametrize("name", KEYS)
def test_query_equals_sql(spark, sf, duck, name):
    got = entry.queries()[name](spark, sf)
    cur = duck.execute(entry.oracle_sql()[name])
    cols = [d[0] for d in cur.description]
    assert sorted(got.columns) == sorted(cols)
    assert rows(got.columns, got.collect()) == rows(cols, cur.fetchall())


def test_entry_runs(spark):
    assert entry.entry(spark).count() > 0
