"""Streams with values past their listed universe: every query of event values takes all rows."""

import glob
import os

import duckdb
import pytest
from test_queries import plain

import __spark_entry__ as entry
from rankengine import queries as core
from rankengine.domain import grid
from rankengine.dyadic import sketch as dyadic

FOLDER = "/root/testdata/sf0.001"
NAMES = ["blue_consistency", "blue_quantiles_value", "errors_min_value_05", "errors_min_value_1", "errors_signed_value_05", "errors_signed_value_1", "errors_tree_digest_value_05", "errors_tree_digest_value_1", "min_counters_value", "min_node_estimates", "min_quantiles_value", "signed_counters_arrow", "signed_counters_value", "signed_f2_by_level", "signed_node_estimates", "signed_quantiles_value", "signed_rank_probe", "subset_counters_value", "subset_quantiles_value", "tree_digest_merge", "tree_digest_value", "tree_digest_value_quantiles"]
WITHOUT_SQL = ["errors_blue", "eta_sweep"]


@pytest.fixture(scope="module")
def wide(tmp_path_factory):
    """The small tables with some event values of 2^16 cents and more."""
    folder, con = tmp_path_factory.mktemp("wide"), duckdb.connect()
    for p in glob.glob(f"{FOLDER}/*.parquet"):
        if os.path.basename(p) != "events.parquet":
            os.symlink(p, folder / os.path.basename(p))
    con.execute(f"copy (select * replace (round(value * 2.5, 2) as value) from '{FOLDER}/events.parquet') to '{folder}/events.parquet' (format parquet)")
    con.execute(f"create view events as select * from '{folder}/events.parquet'")
    assert con.execute("select max(value) from events").fetchone()[0] > 655.36
    return str(folder), con


def sql_of(name):
    """The registered SQL; where that descends from one root of 16 levels, the same over the 17 that the values need."""
    if not name.startswith(("errors_min_", "errors_signed_")):
        return entry.oracle_sql()[name]
    method, eps = name.split("_")[1], float("0." + name.split("_")[-1])
    s = dyadic.params(method, 17, eps)
    return core.errors_sql(core.descent_sql(core.ITEMS_VALUE, s, grid(eps)), tail=f", {core._sketch_bytes_sql(method, '17', str(eps))} as bytes")


@pytest.mark.parametrize("name", NAMES)
def test_all_values_count(spark, wide, name):
    folder, con = wide
    df = entry.queries()[name](spark, folder)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    result = con.execute(sql_of(name))
    order = sorted(range(len(result.description)), key=lambda i: result.description[i][0])
    assert [result.description[i][0] for i in order] == columns
    assert got == sorted((tuple(plain(r[i]) for i in order) for r in result.fetchall()), key=str)


@pytest.mark.parametrize("name", WITHOUT_SQL)
def test_measured_errors_stay_small(spark, wide, name):
    rows = [r.asDict() for r in entry.queries()[name](spark, wide[0]).collect()]
    assert rows and all(0 <= r.get("max_err", 0) <= 0.05 * 1.5 and r["rel_err"] < 2 for r in rows)
