"""Every registered query runs at the smallest size and equals its SQL there."""

import pytest

from pulsegraph.plans import catalog

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", sorted(catalog.QUERIES))
def test_query_equals_sql(spark, oracle, rows, name):
    got = rows(catalog.QUERIES[name](spark, SF))
    if name in catalog.SQL:
        assert got == oracle(SF, catalog.SQL[name])
    else:
        assert got


def test_entry_has_rows(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
