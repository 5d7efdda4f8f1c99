"""Every query with SQL of its own against that SQL, on the smallest tables."""

import pytest

from tests.compare import assert_same
from weavesample.workloads import measures, methods, surround

BOOKS = (methods.book, measures.book, surround.book)
ALL = {k: (q, b.sql.get(k)) for b in BOOKS for k, q in b.queries.items()}


@pytest.mark.parametrize("name", sorted(ALL))
def test_query(spark, sf_dir, name):
    query, sql = ALL[name]
    df = query(spark, sf_dir)
    if sql is None:
        assert df.count() > 0
    else:
        assert_same(df, sql, sf_dir)


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 256
    assert set(e.oracle_sql()) <= set(e.queries())
    assert set(ALL) <= set(e.queries())
