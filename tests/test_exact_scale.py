"""Exact methods under skew: many rounds, heavy values, hot groups, overlapping brackets."""

from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from rankengine import exact
from rankengine.domain import fractions

PHIS = ["0.001", "0.1", "0.25", "0.5", "0.51", "0.9", "0.999"]


def rows(spark, n=6000):
    """A third of the rows are one value, a third lie in a tiny interval, the rest anywhere."""
    x = F.pmod(F.xxhash64("id"), F.lit(1 << 40))
    v = F.when(F.col("id") % 3 == 0, F.lit(777)).when(F.col("id") % 3 == 1, 5000 + x % 50).otherwise(x % 1_000_000)
    return spark.range(n).select(v.alias("v"), F.when(F.col("id") % 3 == 0, F.lit(None).cast("string")).when(F.col("id") % 5 == 0, "b").otherwise("a").alias("g"))


def brute(values, phis=PHIS):
    values = sorted(values)
    return {p: values[int(p * len(values))] for p in fractions(phis)}


@pytest.mark.parametrize("direct", [1, 40, 10_000])
def test_rounds_end_in_the_exact_values(spark, direct):
    df = rows(spark)
    positions, size = exact._positions(exact._rows(df, "v"), PHIS)
    got = exact.select_positions(exact._rows(df, "v"), positions, size, ranges=4, direct=direct)
    assert {r.phi: r.value for r in got.collect()} == brute([r.v for r in df.collect()])


@pytest.mark.parametrize("passes", [1, 2, 3, 5])
def test_passes_with_several_fractions(spark, passes):
    df = rows(spark)
    got = exact.multipass(df, "v", PHIS, passes, eps=0.1)
    assert {r.phi: r.value for r in got.collect()} == brute([r.v for r in df.collect()])


def test_hot_and_null_groups(spark, monkeypatch):
    monkeypatch.setattr(exact, "RANGE_ROWS", 50)  # many ranges
    df = rows(spark)
    groups = {}
    for r in df.collect():
        groups.setdefault(r.g, []).append(r.v)
    want = {(g, p): v for g, own in groups.items() for p, v in brute(own).items()}
    for method in (exact.by_sort, exact.by_counts):
        assert {(r.g, r.phi): r.value for r in method(df, "v", PHIS, by=["g"]).collect()} == want


def test_overlapping_intervals_become_one():
    spans = {Decimal(1): (None, 5, 0), Decimal(2): (3, 9, 2), Decimal(3): (9, 12, 7), Decimal(4): (20, None, 11)}
    whole = (None, 9, 0)
    assert exact._apart(spans) == {Decimal(1): whole, Decimal(2): whole, Decimal(3): (9, 12, 7), Decimal(4): (20, None, 11)}


def test_empty_and_single(spark):
    df = spark.createDataFrame([], "v long")
    assert exact.by_sort(df, "v", PHIS).count() == exact.by_counts(df, "v", PHIS).count() == exact.multipass(df, "v", PHIS).count() == 0
    one = spark.createDataFrame([(None,), (4,)], "v long")
    assert {r.value for r in exact.multipass(one, "v", PHIS).collect()} == {r.value for r in exact.by_sort(one, "v", PHIS).collect()} == {4}


def test_no_window_without_keys(spark):
    df = rows(spark)
    positions, _ = exact._positions(exact._rows(df, "v"), PHIS)
    plan = exact.select_positions(exact._rows(df, "v"), positions, direct=40)._jdf.queryExecution().executedPlan().toString()
    assert "SinglePartition" not in plan
