"""Queries of trees whose SQL twins have three levels, however many points there are."""

from __future__ import annotations

from collections import Counter

import duckdb
import pytest

from leafbias.plans.spec import IndexStats, SampleSpec, level_sizes

QUERIES = [
    "descent_visits",
    "descent_sample",
    "descent_naive",
    "descent_uniform",
    "gross_size_forms",
    "cost_forms",
    "point_probability_descent",
    "sql_tree_descent",
    "batch_counts",
    "batch_nodes",
]


def test_fixed_height():
    assert level_sizes(59, 102, 3) == [59, 1, 1] and level_sizes(35_295, 102, 3) == [35_295, 347, 1]
    assert level_sizes(589, 102, 3) == level_sizes(589, 102) and level_sizes(7, 9, 1) == [7]


def test_wide_root(spark):
    """A root with more children than a page holds reaches all of them."""
    from leafbias.operators.samplers import _one_level, paths

    s = IndexStats(12_000, 1_200, 5, 240, 3, 1_441, 9.0, 0.5, 6_000.0)
    leaves = paths(spark, SampleSpec(10), s, 0, 20_000, abort=False)
    assert {r.node for r in leaves.selectExpr("leaf_id div 5 as node").distinct().collect()} == set(range(240))
    top = _one_level(spark.createDataFrame([(0, 50_000)], "node long, n long"), 2, s.sizes, 5, 7).collect()
    assert sorted(r.node for r in top) == list(range(240)) and sum(r.n for r in top) == 50_000


@pytest.mark.parametrize("name", QUERIES)
def test_same_as_sql(spark, sf, name):
    import __spark_entry__ as entry

    rows = entry.queries()[name](spark, sf)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{sf}/lineitem.parquet'")
    theirs = con.execute(f"SELECT {', '.join(rows.columns)} FROM ({entry.oracle_sql()[name]}) q").fetchall()
    assert Counter(map(tuple, rows.collect())) == Counter(theirs)
