"""Queries that once made their data up: each follows the given tables and its SQL."""

import duckdb
import pytest

import __spark_entry__ as entry

from .test_engine import TABLES, plain

SMALL, LARGER = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
MOVED = [
    "assign_uniform",
    "bisect_blocks",
    "bisection_limits",
    "cosine_decay",
    "created_cells",
    "curve_path",
    "diff_null_safe",
    "epoch_balance_moving",
    "epoch_texec_moving",
    "grain_count",
    "heun_step",
    "hilbert_cells",
]


def rows_of(df):
    columns = sorted(df.columns)
    return sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)


@pytest.mark.parametrize("name", MOVED)
def test_result_follows_the_given_table(spark, name):
    con = duckdb.connect()
    for table in TABLES:
        con.execute(f"create view {table} as select * from '{SMALL}/{table}.parquet'")
    found = con.execute(entry.oracle_sql()[name])
    names = [d[0] for d in found.description]
    want = sorted((tuple(plain(r[names.index(c)]) for c in sorted(names)) for r in found.fetchall()), key=str)
    got = rows_of(entry.queries()[name](spark, SMALL))
    assert got and got == want
    # made-up data are the same beside every table
    assert got != rows_of(entry.queries()[name](spark, LARGER))
