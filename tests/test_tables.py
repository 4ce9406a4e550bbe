"""Queries that once made their data up: they read the given tables, and hold to their SQL at every size."""

import duckdb
import pytest

from rankweave.queries import QUERIES, SQL

from .conftest import DATA

NAMES = [
    "bounds_certificate",
    "bounds_exceedance",
    "bounds_exponent",
    "bounds_grouped_simulation",
    "bounds_independence",
    "bounds_lower_tail",
    "bounds_one_sided_mean",
    "bounds_renaming",
    "bounds_sweep",
    "bounds_worst_case",
    "prop_boolean",
    "prop_laws",
]


@pytest.mark.parametrize("name", NAMES)
def test_tables_decide(spark, name):
    found = []
    for size in ("sf0.001", "sf0.01"):
        con = duckdb.connect()
        for t in ("part", "orders", "lineitem"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{size}/{t}.parquet'")
        got = QUERIES[name](spark, f"{DATA}/{size}")
        found.append(sorted(map(tuple, got.collect())))
        assert found[-1] and found[-1] == sorted(con.execute(SQL[name]).fetchall())
    assert found[0] != found[1]
