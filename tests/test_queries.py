"""Every registered query with SQL gives DuckDB's rows on the smallest tables."""

import pytest

from listpack.plans import relational  # noqa: F401
from listpack.plans.queries import QUERIES, SQL


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(name, same):
    same(QUERIES[name], SQL[name])


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_query_without_sql_runs(name, spark):
    from .conftest import SF

    assert QUERIES[name](spark, SF).count() > 0


#: Queries that once made up their own rows.
READERS = ("m16_worked_examples", "a08_improvement", "a16_beats_entropy", "c02_fixed_set_bits", "c11_minimal_binary", "m07_field_widths", "s10_synthetic", "w13_waste_power_law",)


@pytest.mark.parametrize("name", READERS)
def test_query_reads_a_given_table(name, spark, tmp_path):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).collect()
