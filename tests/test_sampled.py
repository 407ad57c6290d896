import numpy as np
import pytest

from rankengine.domain import grid
from rankengine.summaries import sampled


def worst(values, state, eps):
    s, n = np.sort(values), len(values)
    return max(abs(np.searchsorted(s, x) - float(p) * n) for p, x in zip(grid(eps), state.weighted().query(grid(eps), n))) / n


@pytest.mark.parametrize("kind", ["halving", "collapse"])
def test_success_over_seeds(kind):
    values = np.random.default_rng(1).random(20_000)
    errors = [worst(values, sampled.summarize(values, 0.05, kind, seed), 0.05) for seed in range(30)]
    assert np.mean(np.array(errors) <= 0.05) >= 0.8


def test_plain_collapse_is_deterministic_and_right():
    values = np.random.default_rng(2).permutation(20_000).astype(float)
    a, b = (sampled.summarize(values, 0.05, "collapse_plain", seed) for seed in (1, 2))
    assert worst(values, a, 0.05) <= 0.05 and a.weighted().query(grid(0.05), 20_000) == b.weighted().query(grid(0.05), 20_000)


@pytest.mark.parametrize("n", [1, 17, 1000, 12_345])
def test_weights_and_fixed_space(n):
    h, b, s = sampled.params(0.05)
    state = sampled.summarize(np.arange(n, dtype=float), 0.05, "halving")
    assert state.weighted().weights.sum() == pytest.approx(n, abs=2 ** max(l for l in [0, *(x for x, _ in state.buffers)]) * 2)
    assert len(state.buffers) < b and all(len(v) <= s for _, v in state.buffers) and sampled.fixed_bytes(0.05) == 4 * b * s


def test_unbiased_over_seeds():
    values = np.random.default_rng(3).random(5000)
    ranks = [sampled.summarize(values, 0.1, "halving", seed).weighted().rank(0.5) for seed in range(60)]
    truth = (values < 0.5).sum()
    assert abs(np.mean(ranks) - truth) < 4 * np.std(ranks) / np.sqrt(60) + 5


def test_census_of_the_merge_tree():
    eps = 0.1
    h, b, s = sampled.params(eps)
    state = sampled.summarize(np.arange(float(s * 2 ** (h + 1))), eps, "halving")
    made = sampled.census(state.trace)
    assert made[(0, True)] == 2 ** (h - 1)
    assert all(made[(l, True)] == 2 ** (h - 2) for l in (1, 2) if (l, True) in made)


def test_active_level():
    h, b, s = sampled.params(0.05)
    state = sampled.Halving(0.05)
    for factor, level in ((1, 0), (2, 1), (3, 2), (4, 2), (5, 3)):
        state.n = s * 2 ** (h - 1) * factor
        assert state.level() == level


def test_spark_summary(spark):
    from rankengine import measure

    df = spark.range(30_000).selectExpr("cast(id * 7919 % 30011 as double) as v")
    for kind in ("halving", "collapse"):
        made = sampled.build(df, "v", 0.05, kind)
        err = measure.max_error(measure.rank_error(df, "v", sampled.query(made, grid(0.1)))).first()["max_err"]
        assert err <= 0.1
        assert {r["value"] for r in sampled.query(made, ["0.5"]).collect()} == {r["value"] for r in sampled.query(sampled.build(df, "v", 0.05, kind), ["0.5"]).collect()}
    sample = sampled.uniform(df.selectExpr("v", "cast(v as long) as k"), "v", "k", 0.1)
    assert sample.count() == sampled.sample_size(0.1)
