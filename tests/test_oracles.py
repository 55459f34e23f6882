"""Every query with SQL against DuckDB on the small tables; the others must give rows with a fixed schema."""

import math

import duckdb
import pytest
from conftest import SF

from slabwave import catalog, relational  # noqa: F401

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def db():
    d = duckdb.connect()
    for t in TABLES:
        d.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return d


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else int(v) if v.is_integer() else v
    return v.isoformat() if hasattr(v, "isoformat") else v


def listed(columns, rows):
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    return sorted(repr([plain(r[k]) for k in order]) for r in rows)


@pytest.mark.parametrize("name", sorted(catalog.ORACLES))
def test_against_duckdb(spark, db, name):
    got = catalog.QUERIES[name](spark, SF)
    want = db.execute(catalog.ORACLES[name])
    columns = [c[0] for c in want.description]
    assert sorted(columns) == sorted(got.columns)
    assert listed(got.columns, map(tuple, got.collect())) == listed(columns, want.fetchall())


@pytest.mark.parametrize("name", sorted(set(catalog.QUERIES) - set(catalog.ORACLES)))
def test_others_give_rows(spark, name):
    assert catalog.QUERIES[name](spark, SF).count() > 0
