"""Registered queries against their DuckDB twins, and the entry points."""

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry

FOLDER = "/root/testdata/sf0.001"
NAMES = ["exact_sort_price", "exact_by_segment", "exact_string_name", "exact_date_order", "exact_decimal_price", "exact_float_code", "exact_rank_probe", "multipass_exact_price", "builtin_percentiles", "turnstile_remaining_orders", "turnstile_cancel_lineitem", "signed_counters_value", "min_counters_value", "subset_counters_value", "signed_counters_arrow", "dyadic_counts_price", "signed_node_estimates", "min_node_estimates", "signed_rank_probe", "signed_f2_by_level", "tree_digest_value", "blue_example", "blue_toy_variance", "blue_consistency", "band_batch_name", "band_theory_total", "uniform_sample_rows", "hist_price", "cdf_value", "pdf_value", "ks_flag_pair", "asof_last_purchase", "range_join_bands", "table_function_quartiles", "advice", "stream_counters_events", "sessions_by_user"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for p in glob.glob(f"{FOLDER}/*.parquet"):
        con.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    return con


def plain(v):
    return round(float(v), 9) if isinstance(v, float) or hasattr(v, "quantize") else v


@pytest.mark.parametrize("name", NAMES)
def test_equals_sql(spark, duck, name):
    df = entry.queries()[name](spark, FOLDER)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    result = duck.execute(entry.oracle_sql()[name])
    order = sorted(range(len(result.description)), key=lambda i: result.description[i][0])
    assert [result.description[i][0] for i in order] == columns
    assert got == sorted((tuple(plain(r[i]) for i in order) for r in result.fetchall()), key=str)


def test_entry(spark):
    assert entry.entry(spark).where("not within_eps").count() == 0


def test_entry_as_the_first_query_of_a_session(duck):
    import json
    import subprocess
    import sys

    code = "import json; from pyspark.sql import SparkSession as S; import __spark_entry__ as e; s = S.builder.master('local[2]').config('spark.ui.enabled', 'false').getOrCreate(); print('rows', json.dumps(sorted([r.phi, r.exact, r.within_eps] for r in e.entry(s).collect())))"
    said = subprocess.run([sys.executable, "-c", code], check=True, cwd=os.path.dirname(entry.__file__), capture_output=True, text=True).stdout
    got = json.loads(next(x for x in said.split("\n") if x.startswith("rows "))[5:])
    want = sorted(duck.execute(f"select phi, exact, within_eps from ({entry.oracle_sql()['band_batch_price']})").fetchall())
    assert [tuple(map(plain, r)) for r in got] == [tuple(map(plain, r)) for r in want] and len(got) == 99


def test_library_stands_without_the_training_data_operators():
    import subprocess
    import sys

    code = "import sys; sys.modules['rankengine.llm'] = None; import __spark_entry__ as e; assert e.llm_queries is None and len(e.queries()) > 60 and not any(n.startswith('op') for n in e.queries())"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=os.path.dirname(entry.__file__))
