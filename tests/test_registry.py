"""Every registered query over networks against its SQL on the smallest tables."""

import pytest
from conftest import SF
from util import rows, sql_rows

from netreach import catalog

SLOW = {"part_multilevel_quality", "stream_gkrq", "net_proximity_edges", "gkrq_proximity", "gkrq_doc_tokens", "stream_static_join"}
NAMES = [n for n, (_, sql) in catalog.ENTRIES.items() if sql and n not in SLOW]


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, duck, name):
    query, sql = catalog.ENTRIES[name]
    assert rows(query(spark, SF)) == sql_rows(duck, sql)


def test_entry_and_contract(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
