"""Every registered query of the library against its DuckDB statement."""

from __future__ import annotations

import os

import duckdb
import pytest

from geoagg import registry
from geoagg.sources.tables import TABLES

#: Many jobs each; their parts are covered by the other queries and by the invariants.
SLOW = {"evp_constant_multisection"}


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def rows_of(rows, columns) -> list[tuple]:
    """Rows with columns by name, sorted by what is not a fraction first."""
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    out = [tuple(r[k] for k in order) for r in rows]
    return sorted(out, key=lambda r: (repr([x for x in r if not isinstance(x, float)]), [x for x in r if isinstance(x, float)]))


def close(a: tuple, b: tuple) -> bool:
    """Equal but for the last rounded digit of fractions, where sums in another order may tip a tie."""
    return all(x == y or (isinstance(x, float) and isinstance(y, float) and abs(x - y) <= 1.1e-4 + 1e-9 * abs(y)) for x, y in zip(a, b, strict=True))


@pytest.mark.parametrize("name", sorted(set(registry.ORACLES) - SLOW))
def test_query_equals_sql(spark, sf, con, name):
    df = registry.QUERIES[name](spark, sf)
    want = con.sql(registry.ORACLES[name])
    assert sorted(df.columns) == sorted(want.columns)
    got, right = rows_of([tuple(r) for r in df.collect()], df.columns), rows_of(want.fetchall(), want.columns)
    assert len(got) == len(right)
    assert [(a, b) for a, b in zip(got, right, strict=True) if not close(a, b)] == []
    spark.catalog.clearCache()


def test_entry_points(spark):
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() > 0
    assert os.path.exists(entry.__file__)
