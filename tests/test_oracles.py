"""Every core query that SQL can express, against DuckDB on the smallest tables."""

import pytest

from taxalign.oracles import oracle_sql
from taxalign.queries import queries
from tests.conftest import same_rows


@pytest.mark.parametrize("name", sorted(set(oracle_sql()) - {"cut_violations"}))
def test_query_equals_sql(spark, sf, duck, name):
    same_rows(queries()[name](spark, sf), duck, oracle_sql()[name])


def test_every_sql_has_a_query():
    assert set(oracle_sql()) <= set(queries())
