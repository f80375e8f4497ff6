"""The driver contract on the smallest tables: a choice of queries against their SQL."""

import math

import duckdb
import pytest

import __spark_entry__ as E

SF = "/root/testdata/sf0.001"
NAMES = ["d02", "d07", "d10", "d12", "d19", "d22", "d24", "tensor_contract_po", "packed_scan_o", "insert_if_absent", "grow_bridge", "asof_order_before_event", "stream_window", "stream_state", "stream_stream", "agg_having"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    return con


def plain(rows, columns):
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    value = lambda x: float(x) if isinstance(x, int | float) and not isinstance(x, bool) else None if x is None else str(x)
    return sorted(([value(r[k]) for k in order] for r in rows), key=str)


def same(a, b):
    return len(a) == len(b) and all(x == y or (isinstance(x, float) and isinstance(y, float) and math.isclose(x, y, rel_tol=1e-9)) for r, s in zip(a, b, strict=True) for x, y in zip(r, s, strict=True))


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, duck, name):
    df = E.queries()[name](spark, SF)
    found = duck.execute(E.oracle_sql()[name])
    columns = [c[0] for c in found.description]
    assert sorted(columns) == sorted(df.columns)
    assert same(plain([tuple(r) for r in df.collect()], df.columns), plain(found.fetchall(), columns))


def test_entry(spark):
    assert E.entry(spark).count() > 0


def test_oracles_name_queries():
    assert set(E.oracle_sql()) <= set(E.queries())
