"""A part of the registry against DuckDB at the smallest scale; the driver holds all of it at a larger one."""

import math

import duckdb
import pytest

from propbounds import registry
from propbounds.sources.catalog import TABLES

SF = "/root/testdata/sf0.001"
NAMES = [
    "stream_tumbling_user", "stream_sliding_user", "stream_session_user", "stream_dedup_user", "stream_bounds_user",
    "stream_alerts_user", "stream_late_axioms_user", "stream_late_rows_user", "mine_part", "mine_all", "unqualified_commerce", "outlier_hampel_order",
    "cliques_recursive_part", "asof_bounds_order", "udaf_hampel_customer", "set_total_part", "ab_domain_part",
]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def comparable(columns, rows):
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    clean = lambda x: None if x is None or (isinstance(x, float) and math.isnan(x)) else round(x, 6) if isinstance(x, float) else x
    return sorted(columns), sorted((tuple(clean(r[k]) for k in order) for r in rows), key=repr)


@pytest.mark.parametrize("name", NAMES)
def test_spark_equals_duckdb(spark, duck, name):
    df = registry.queries()[name](spark, SF)
    got = comparable(df.columns, [tuple(r) for r in df.collect()])
    told = duck.execute(registry.oracle_sql()[name])
    want = comparable([d[0] for d in told.description], told.fetchall())
    assert got == want
