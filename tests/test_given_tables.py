"""Measures of patterns run on the given tables and equal their DuckDB twins; the orbits of the known shapes."""

import duckdb
import pytest

import __spark_entry__ as entry
from contmatch.plans.query import FIXTURES, automorphisms, orbits

SF = "/root/testdata/sf0.01"
SHAPES = {"qtail": (2, 7, 4), "qstar3": (6, 2, 1), "qtri": (6, 1, 1), "qsq": (4, 2, 1), "qpath4": (1, 6, 3), "qk4": (4, 4, 3)}


@pytest.mark.parametrize("name", ["automorphisms", "expected_dual_speedup", "orbit_report", "ops_udtf_match"])
def test_reads_orders_and_equals_sql(spark, name):
    db = duckdb.connect()
    for t in ("lineitem", "orders"):
        db.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    want = db.sql(entry.oracle_sql()[name])
    got = entry.queries()[name](spark, SF)
    assert got.columns == want.columns
    rows = want.fetchall()
    assert sorted(map(tuple, got.collect())) == sorted(rows)
    # The rows come from the orders: every one, or every update or subgraph, is counted.
    counted = {"automorphisms": "subgraphs", "expected_dual_speedup": "searches"}.get(name, "orders")
    least = db.execute("select count(distinct l_orderkey) from lineitem").fetchone()[0] if counted == "orders" else 100
    assert sum(r[want.columns.index(counted)] for r in rows) >= least


def test_known_shapes():
    for k, found in SHAPES.items():
        q = FIXTURES[k]
        assert (len(automorphisms(q)), len(orbits(q)), len(orbits(q, "edge"))) == found
