"""Queries that once made their data up read given tables and equal their SQL."""

import pytest
from test_queries import FOLDER, duck, plain  # noqa: F401

import __spark_entry__ as entry
from rankengine.sources import io

NAMES = ["advice", "blue_example", "blue_toy_variance", "space_fixed_sizes", "synthetic_normal", "synthetic_uniform"]


@pytest.mark.parametrize("name", NAMES)
def test_reads_a_given_table(spark, duck, monkeypatch, name):  # noqa: F811
    read, table = [], io.table
    monkeypatch.setattr(io, "table", lambda s, d, t: read.append(t) or table(s, d, t))
    df = entry.queries()[name](spark, FOLDER)
    assert read
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    want = duck.execute(f"select {', '.join(columns)} from ({entry.oracle_sql()[name]})").fetchall()
    assert got == sorted((tuple(map(plain, r)) for r in want), key=str)
