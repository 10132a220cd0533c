"""Every query with SQL against DuckDB on the smallest tables; the slowest are left to the driver."""

import datetime
import decimal

import duckdb
import numpy as np
import pytest

from privnn import queries

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: A part of the registry that covers every module; all of it runs at the next scale in the driver.
NAMES = ["poi_uniform", "poi_gauss", "hb_root", "nn_hilbert", "nn_hilbert_key", "plan_cuts", "nn_grid", "fit_coeffs", "product_ones", "product_blocks", "fetch_column", "itemsets_2", "partition_balance_ones", "cloak_regions", "attack_survivors", "sql_nn_hilbert", "stream_nn", "stream_attack", "colocated_users"]


def plain(v):
    if isinstance(v, (list, tuple, np.ndarray)):
        return tuple(map(plain, v))
    if isinstance(v, float):
        return round(v, 9)
    if isinstance(v, decimal.Decimal):
        return int(v)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    return v


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, sf, duck, name):
    df = queries.QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=repr)
    cursor = duck.execute(queries.ORACLES[name])
    names = [d[0] for d in cursor.description]
    want = sorted((tuple(plain(r[names.index(c)]) for c in columns) for r in cursor.fetchall()), key=repr)
    assert sorted(names) == columns and got == want


def test_entry(spark, sf):
    assert queries.flagship(spark, sf).count() > 0
