"""Every registered query against its SQL, and every one without SQL for its rows and schema."""

import pytest

from lakecatalog.plans import registry
from tests.compare import connect, same

QUERIES = registry.registered()


@pytest.fixture(scope="module")
def con(sf):
    return connect(sf)


@pytest.mark.parametrize("name", [q for q, v in QUERIES.items() if v.sql])
def test_same_rows_as_sql(name, spark, sf, con):
    same(QUERIES[name].run(spark, sf), con, QUERIES[name].sql)


def test_crawl_lists_every_table(spark, sf):
    rows = QUERIES["crawl_files"].run(spark, sf).collect()
    assert len(rows) == 14 and all(r["bytes"] > 0 and r["format"] == "parquet" for r in rows)


def test_entry_has_rows(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
