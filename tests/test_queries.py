"""Every registered query against its SQL at the smallest scale, and plan shapes."""

from __future__ import annotations

import os

import duckdb
import pytest

from arbordex import queries as q
from arbordex.sources.publish import order_tree

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture
def duck(tiny):
    con = duckdb.connect()  # one for each query: after an internal error a connection is of no more use
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    return con


def rows_of(df):
    df = df[sorted(df.columns)].astype(object)
    return sorted(repr(tuple(None if x != x else x for x in r)) for r in df.itertuples(index=False, name=None))


#: Queries of many jobs; run with ALL_QUERIES=1. The methods behind them have tests of their own.
SLOW = ("volume_", "calls_", "reducer_", "reduce_", "filter_rates", "trace_ablation", "cover_stats", "renumbered", "two_phase", "scan_all", "block_", "twig_branch", "twig_path", "twig_two", "index_size", "resolve")
NAMES = [n for n in sorted(q.QUERIES) if os.environ.get("ALL_QUERIES") or not n.startswith(SLOW) or n in ("block_vectors", "calls_skeleton_pruned", "volume_two_node", "twig_path_blocks")]


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, tiny, duck, name):
    got = q.QUERIES[name](spark, tiny).toPandas()
    if name not in q.ORACLE_SQL:
        assert len(got.columns)
        return
    want = duck.execute(q.ORACLE_SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows_of(got) == rows_of(want)


def test_filters_reach_the_scan(spark, tiny):
    plan = order_tree(spark, tiny, ["status"])._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "l_orderkey" not in plan


def test_everything_is_registered():
    import __spark_entry__

    assert set(q.QUERIES) <= set(__spark_entry__.queries())
    assert os.path.exists("bench.py")
