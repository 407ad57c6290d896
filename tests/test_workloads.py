"""Measures and experiments: what each returns, and the behaviour that the published study reports."""

from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from rankengine import exact, measure, workloads
from rankengine.api import quantiles
from rankengine.domain import grid
from rankengine.dyadic import sketch as dyadic
from rankengine.summaries import sampled

FOLDER = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def value(spark):
    items, domain = workloads.stream(spark, FOLDER, "value")
    return items.cache(), domain


def test_every_fraction_and_several_copies(spark, value):
    items, domain = value
    phis = ["0.013", "0.5", "0.877"]
    for options in ({"scope": "all"}, {"method": "halving", "copies": 3}):
        got = quantiles(items, "item", phis, eps=0.1, domain=domain, **options)
        assert measure.max_error(measure.rank_error(items, "item", got)).first()["max_err"] <= 0.1
        assert got.count() == 3


def test_measures(spark, value):
    items, domain = value
    runs = measure.repeat(lambda s: measure.rank_error(items, "item", quantiles(items, "item", grid(0.1), "signed_dyadic", 0.1, domain, seed=s)), (1, 2))
    by_seed = {r.seed: r.avg_err for r in measure.avg_error(runs, "seed").collect()}
    assert by_seed.keys() == {1, 2}
    one, two = (runs.where(F.col("seed") == s) for s in (1, 2))
    assert measure.relative(one, two).first()["rel_err"] == pytest.approx(by_seed[1] / by_seed[2])
    assert measure.update_time(items, 1000) > 0 and measure.throughput(items, 1000) > 0


def test_a_wrong_answer_is_an_error(spark, value):
    items, _ = value
    least = items.agg(F.min("item")).first()[0]
    wrong = spark.createDataFrame([(Decimal("0.9"), least)], "phi decimal(18,9), value long")
    assert not measure.guarantee(measure.rank_error(items, "item", wrong), 0.1).first()["ok"]


def test_reconciled_answers_beat_raw_ones_on_average(spark, value):
    items, domain = value
    swept = workloads.eta_sweep(items, domain, [0.05], [1.0, 0.1, 0.01]).collect()
    sizes = [r.tree_nodes for r in swept]
    assert sizes == sorted(sizes) and swept[-1].rel_err < 0.8


def test_large_sketches_answer_by_joins(spark, value):
    items, _ = value
    for kind in ("signed", "min"):
        s = dyadic.params(kind, 16, 0.2)
        counters = dyadic.build(items, s).cache()
        a, b = (sorted(map(tuple, dyadic.query(counters, ["0.25", "0.5"], s, limit).collect())) for limit in (1 << 30, 0))
        assert a == b


def test_merged_collapse_keeps_its_weight(spark):
    df = spark.range(64_000).repartition(64).withColumn("v", F.xxhash64("id"))
    for kind in ("collapse", "collapse_plain", "halving"):
        row = sampled.build(df, "v", 0.1, kind).first()
        weight = sum(b["weight"] * len(b["vals"]) for b in row["buffers"])
        assert row["n"] == 64_000 and abs(weight - 64_000) <= 0.02 * 64_000


def test_hot_group_is_summarised_in_place(spark):
    from rankengine.summaries import band

    df = spark.range(20_000).repartition(8).select(F.when(F.col("id") % 3 > 0, "hot").when(F.col("id") % 2 == 0, None).otherwise("b").alias("g"), F.col("id").cast("double").alias("v"))
    for made, query in ((band.build(df, "v", 0.05, by=["g"], fan_in=2, held=50), band.query), (sampled.build(df, "v", 0.05, "halving", by=["g"], fan_in=2), sampled.query)):
        got = {r.g: r.value for r in query(made, ["0.5"]).collect()}
        want = {r.g: r.value for r in exact.by_counts(df, "v", ["0.5"], by=["g"]).collect()}
        assert got.keys() == want.keys() == {"hot", "b", None}
        assert all(abs(got[g] - want[g]) <= 0.05 * 20_000 for g in got)


def test_curves(spark):
    skew = workloads.skew_sweep(spark, 2000, ["tree_digest", "signed_dyadic"], [0.05, 0.25], 0.1)
    assert skew.count() == 4 and skew.where("not ok").isEmpty()
    lengths = workloads.length_sweep(spark, [500, 2000], ["halving"], 0.1)
    assert lengths.select("bytes").distinct().count() == 1
