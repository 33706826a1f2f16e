"""Queries that once made their data up read the given tables, and equal their SQL there."""

import re

import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.01"
NAMES = ["capture_table", "ratio_matrix", "sql_functions_bounds", "op_prune_low_degree", *[f"exact_{m}_{g}" for g in ("f4", "f5") for m in ("leaders", "ie", "first_cover")]]


@pytest.mark.parametrize("name", NAMES)
def test_reads_a_table_and_equals_sql(spark, duck, name):
    sql = entry.oracle_sql()[name]
    assert re.search(r"FROM (lineitem|events)\b", sql)
    got = entry.queries()[name](spark, SF)
    ex = duck("sf0.01").execute(sql)
    cols = [c[0] for c in ex.description]
    assert sorted(cols) == sorted(got.columns)
    rows = sorted(map(tuple, got.select(*cols).collect()))
    assert rows and rows == sorted(ex.fetchall())
