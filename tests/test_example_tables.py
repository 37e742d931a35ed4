"""The queries of the running example ask a given table, and equal their SQL over it."""

import pytest

import __spark_entry__ as entry
from tests import test_queries
from tests.test_queries import db  # noqa: F401

NAMES = ("example_frontier_after", "example_frontier_before", "example_global_transfers", "example_origin", "example_placement", "example_visible", "program_size")


@pytest.mark.parametrize("name", NAMES)
def test_example_queries_read_a_table(spark, db, name):  # noqa: F811
    assert "FROM lineitem" in entry.oracle_sql()[name]
    test_queries.test_query_equals_its_sql(spark, db, name)
