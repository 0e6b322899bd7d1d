"""Every query of the library gives what its SQL gives."""

import pytest

from distagg import catalog

SQL = catalog.oracle_sql()


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(name, same):
    same(catalog.queries()[name], SQL[name])


def test_queries_without_sql_run(spark, sf):
    for name in sorted(set(catalog.queries()) - set(SQL)):
        assert catalog.queries()[name](spark, sf).count() > 0, name


def test_entry_imports_and_lists_queries():
    import __spark_entry__ as e

    assert set(SQL) <= set(e.queries()) and set(e.oracle_sql()) <= set(e.queries())
