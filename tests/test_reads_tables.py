"""Queries whose jobs run on given tables."""

from __future__ import annotations

from collections import Counter

import duckdb
import pytest

QUERIES = [
    "directory_footprint",
    "max_fanouts",
    "nc_match",
    "planted_five_dims",
    "planted_metro",
    "planted_one_big",
    "planted_two",
    "scripted_descent",
    "scripted_pass",
    "sql_leaf_draws",
    "worked_example",
]


@pytest.mark.parametrize("name", QUERIES)
def test_reads_a_table(spark, sf, name, tmp_path):
    """Rows are those of the SQL over the tables, and there is no result without tables."""
    import __spark_entry__ as entry

    rows, con = entry.queries()[name](spark, sf), duckdb.connect()
    for t in ("lineitem", "orders", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    theirs = con.execute(f"SELECT {', '.join(rows.columns)} FROM ({entry.oracle_sql()[name]}) q").fetchall()
    assert Counter(map(tuple, rows.collect())) == Counter(theirs) and theirs
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        entry.queries()[name](spark, str(tmp_path)).collect()
