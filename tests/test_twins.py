"""Every registered query against its SQL twin in DuckDB, as the driver compares them."""

import decimal

import duckdb
import pytest

from deepsample.queries import ORACLES, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


def _plain(v):
    return ("dec", str(v)) if isinstance(v, decimal.Decimal) else v


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_twin(spark, sf, duck, name):
    got = QUERIES[name](spark, sf)
    names = sorted(got.columns)
    rows = sorted((tuple(_plain(r[c]) for c in names) for r in got.collect()), key=repr)
    done = duck.execute(ORACLES[name])
    columns = [d[0] for d in done.description]
    assert sorted(columns) == names
    at = [columns.index(c) for c in names]
    assert rows == sorted((tuple(_plain(r[i]) for i in at) for r in done.fetchall()), key=repr)


def test_every_query_has_a_twin_or_a_test():
    tested = {"drilldown_random_order", "srs_by_walks", "neighborhood_adaptive", "neighborhood_poststratified", "sketch_report", "api_estimates", "api_sql", "neighborhood_from_walks", "w09_poststrat"}
    assert {q for q in QUERIES if q not in ORACLES} <= tested
