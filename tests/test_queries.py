"""Registered queries against their SQL on the smallest tables, and what the entry promises."""

import pytest

import __spark_entry__
from edgeworks import queries

TINY = "/root/testdata/sf0.001"
# Quick ones here; the driver compares all of them.
NAMES = [n for n in queries.oracle_sql() if n.startswith(("rel_", "udf_", "spmv_grid", "csr", "grid_c", "adj_radix", "placement_b", "break", "loading", "radix", "rmat_d"))]


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, duck, check_rows, name):
    check_rows(queries.queries()[name](spark, TINY), duck, queries.oracle_sql()[name])


def test_every_sql_has_its_query():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_entry_gives_ten_rows(spark):
    rows = __spark_entry__.entry(spark).collect()
    assert len(rows) == 10 and rows[0]["rank"] >= rows[-1]["rank"]


READERS = ["build_scaling_work", "advisor_answer_key", "break_even", "loading_model", "rmat_degrees", "rmat_edges", "radix_passes"]


@pytest.mark.parametrize("name", READERS)
def test_query_reads_its_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        queries.queries()[name](spark, str(tmp_path)).collect()
