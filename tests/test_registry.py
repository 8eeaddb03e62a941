"""Every registered query against DuckDB on the smallest tables."""

import duckdb
import pytest

import __spark_entry__
from setplan import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    c.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_its_sql(spark, sf, duck, name):
    frame = registry.queries()[name](spark, sf)
    got = [tuple(r) for r in frame.select(*sorted(frame.columns)).collect()]
    found = duck.execute(registry.oracle_sql()[name])
    columns = [c[0] for c in found.description]
    order = sorted(range(len(columns)), key=columns.__getitem__)
    want = [tuple(r[i] for i in order) for r in found.fetchall()]
    assert sorted(columns) == sorted(frame.columns)
    assert sorted(map(repr, got)) == sorted(map(repr, want))


@pytest.mark.parametrize("name", sorted(set(registry.queries()) - set(registry.oracle_sql())))
def test_other_queries_run(spark, sf, name):
    assert registry.queries()[name](spark, sf).count() > 0


def test_entry(spark):
    frame = __spark_entry__.entry(spark)
    assert frame.columns == ["itemset", "supp_a", "supp_b", "supp_c", "supp_d"] and frame.count() >= 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
