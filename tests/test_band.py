import numpy as np
import pytest

from rankengine.domain import grid
from rankengine.summaries import band

STREAMS = {
    "random": np.random.default_rng(1).random(3000),
    "sorted": np.arange(3000.0),
    "reversed": np.arange(3000.0)[::-1],
    "few values": np.random.default_rng(2).integers(0, 9, 3000).astype(float),
    "one value": np.full(500, 7.0),
    "one row": np.array([4.0]),
}


def worst(values, state, eps):
    s, n, out = np.sort(values), len(values), 0.0
    for phi, x in zip(grid(eps), state.query(grid(eps))):
        low = np.searchsorted(s, x, "left")
        high = max(low, np.searchsorted(s, x, "right") - 1)
        out = max(out, low - float(phi) * n, float(phi) * n - high)
    return out / n


@pytest.mark.parametrize("name", STREAMS)
@pytest.mark.parametrize("variant", band.VARIANTS)
@pytest.mark.parametrize("eps", [0.1, 0.02])
def test_guarantee_and_invariants(name, variant, eps):
    values = STREAMS[name]
    state = band.summarize(values, eps, variant)
    assert state.g.sum() == state.n + 1 and state.check()
    assert worst(values, state, eps) <= eps * (1 + 1e-9) + (0 if len(values) > 1 / eps else 1)
    low, high = state.ranks()
    s = np.sort(values)
    for v, a, b in zip(state.values, low, high):  # each value's ranks meet the promised interval
        first, last = np.searchsorted(s, v, "left"), np.searchsorted(s, v, "right") - 1
        assert a <= last and first <= b


def test_printed_rule_has_one_rank_of_slack():
    values = STREAMS["random"]
    state, s = band.summarize(values, 0.05), np.sort(STREAMS["random"])
    for phi, x in zip(grid(0.05), state.query(grid(0.05), rule="printed")):
        assert abs(np.searchsorted(s, x) - float(phi) * len(s)) <= 0.05 * len(s) + 1


def test_merge_of_parts():
    values = STREAMS["random"]
    for k in (2, 5, 9):
        merged = band.merge([band.summarize(values[i::k], 0.025) for i in range(k)], 0.05)
        assert merged.n == len(values) and worst(values, merged, 0.05) <= 0.05


def test_theory_size_bound():
    for name in ("random", "sorted"):
        n, eps = 3000, 0.02
        assert len(band.summarize(STREAMS[name], eps, "theory").values) <= 11 / (2 * eps) * np.log2(2 * eps * n)


def test_small_eps_is_exact():
    values = np.random.default_rng(3).random(200)
    state = band.summarize(values, 0.001)
    assert len(state.values) == 200 and worst(values, state, 0.01) < 1e-9


def test_rank_bounds():
    values = STREAMS["random"]
    state = band.summarize(values, 0.02)
    for x in (-1.0, 0.1, 0.5, 0.99, 2.0):
        low, high = state.rank(x)
        assert low <= (values < x).sum() <= high


def test_spark_summary_and_negative_control(spark):
    from pyspark.sql import functions as F

    from rankengine import measure

    df = spark.range(20_000).select(F.rand(5).alias("v")).cache()
    answers = band.query(band.build(df, "v", 0.02), grid(0.02))
    assert measure.guarantee(measure.rank_error(df, "v", answers), 0.02).first()["ok"]
    spoilt = answers.withColumn("value", F.col("value") * 0.8)
    assert not measure.guarantee(measure.rank_error(df, "v", spoilt), 0.02).first()["ok"]


def test_strings_nulls_nan_and_groups(spark):
    from decimal import Decimal

    rows = [("a", "x", 1.0), ("a", "y", None), ("a", "z", float("nan")), ("b", None, -0.0), ("b", "w", 0.0)]
    df = spark.createDataFrame(rows, "k string, s string, v double")
    assert band.query(band.build(df, "s", 0.1), ["0.5"]).first()["value"] in ("x", "y")
    assert band.collect(band.build(df, "v", 0.1)).n == 3
    got = {r["k"]: r["value"] for r in band.query(band.build(df, "v", 0.1, by=["k"]), ["0.5"]).collect()}
    assert got == {"a": 1.0, "b": 0.0}
    assert band.query(band.build(df.where("s = 'none'"), "v", 0.1), [Decimal("0.5")]).collect() == []
    with pytest.raises(TypeError):
        band.build(spark.sql("select map(1, 2) as m"), "m", 0.1)
