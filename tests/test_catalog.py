"""Every registered query against its oracle SQL on the smallest tables."""

from __future__ import annotations

import duckdb
import pytest

from bandwagon import catalog
from bandwagon.sources.tables import TABLES

#: Long runs without an oracle; one of their kind is tested elsewhere.
SLOW = {"workload_2", "workload_3", "workload_4", "workload_5", "workload_6", "workload_scaling", "growth_rates", "workload_text_07", "workload_text_03"}
SQL = catalog.oracle_sql()


@pytest.fixture(scope="session")
def con(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return con


def plain(v):
    if isinstance(v, float):
        return repr(round(v, 9))
    if isinstance(v, list | tuple):
        return "[" + ",".join(map(plain, v)) + "]"
    return str(v)


def rows(table):
    names = sorted(table.column_names)
    return names, sorted(tuple(plain(r[c]) for c in names) for r in table.to_pylist())


@pytest.mark.parametrize("name", sorted(set(catalog.queries()) - SLOW))
def test_query(spark, con, sf, name):
    got = rows(catalog.queries()[name](spark, sf).toArrow())
    if name in SQL:
        assert got == rows(con.execute(SQL[name]).to_arrow_table())
    else:
        assert got[1]


def test_every_oracle_has_a_query():
    assert set(SQL) <= set(catalog.queries())


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["item_id", "cluster_id", "distance"]
