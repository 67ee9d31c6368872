"""Every query equals its SQL, which DuckDB runs on the same tables."""

import pytest

from topojoin.plans import catalog

from .conftest import bag


@pytest.mark.parametrize("name", sorted(catalog.QUERIES))
def test_query_equals_sql(name, spark, sf, duck):
    got = catalog.QUERIES[name](spark, sf)
    want = duck.sql(catalog.ORACLE[name])
    assert sorted(got.columns) == sorted(want.columns)
    assert bag(got.collect(), got.columns) == bag(want.fetchall(), want.columns)


def test_entry(spark):
    import __spark_entry__ as e

    df = e.entry(spark)
    assert df.count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


def test_library_without_the_optional_subpackage():
    """Nothing outside the subpackage imports it."""
    from pathlib import Path

    import topojoin

    top = Path(topojoin.__file__).parent
    for p in top.rglob("*.py"):
        if "llm" not in p.relative_to(top).parts:
            assert "llm" not in p.read_text(), p
