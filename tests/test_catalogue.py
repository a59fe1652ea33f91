"""Every registered query with SQL gives the same rows as DuckDB; the deep ones are run at sf0.01 by the driver."""

import pytest

from recql.catalogue import ORACLE_SQL, QUERIES

from .oracle import DATA, assert_same

#: Many rounds for few rows: left to the larger runs.
SLOW = {"tc_order_chain", "tc_part_q49", "wcc_order_chain", "bfs_levels_q49", "wcc_vec_near", "tc_rebuild_index_part_q50", "tc_staged_part_q50"}


@pytest.mark.parametrize("name", [n for n in ORACLE_SQL if n not in SLOW])
def test_same_as_sql(spark, name):
    assert_same(spark, name, QUERIES, ORACLE_SQL)


def test_rows_only(spark):
    for name in set(QUERIES) - set(ORACLE_SQL):
        assert QUERIES[name](spark, DATA).count() > 0
