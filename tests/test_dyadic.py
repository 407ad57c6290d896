import numpy as np
import pytest

from rankengine.domain import grid
from rankengine.dyadic import hashing
from rankengine.dyadic import sketch as dyadic

ITEMS = np.minimum(np.random.default_rng(1).exponential(3000, 20_000).astype(np.int64), 65535)


def filled(s, items=ITEMS):
    c = dyadic.Counters(s)
    c.add(items, np.ones(len(items), np.int64))
    return c


def worst(c, eps, items=ITEMS):
    s, n = np.sort(items), len(items)
    out = 0.0
    for p, x in zip(grid(eps), c.quantiles(grid(eps))):
        low = np.searchsorted(s, x)
        high = max(low, np.searchsorted(s, x, "right") - 1)
        out = max(out, low - float(p) * n, float(p) * n - high)
    return out / n


@pytest.mark.parametrize("kind,eps", [("signed", 0.05), ("min", 0.05), ("subset", 0.3)])
def test_quantiles(kind, eps):
    assert worst(filled(dyadic.params(kind, 16, eps)), eps) <= eps


def test_relation_kernel_and_numpy_agree(spark):
    df = spark.createDataFrame([(int(x),) for x in ITEMS[:3000]], "item long")
    for kind in ("signed", "min", "subset"):
        s = dyadic.params(kind, 16, 0.2) if kind != "subset" else dyadic.params(kind, 16, 0.5)
        a = sorted(map(tuple, dyadic.build(df, s).select("level", "row", "bucket", "c").collect()))
        assert a == sorted(map(tuple, dyadic.build_arrow(df, s).select("level", "row", "bucket", "c").collect())) == sorted(filled(s, ITEMS[:3000]).rows())


def test_linearity_and_deletions(spark):
    s = dyadic.params("signed", 16, 0.1)
    a, b = (spark.createDataFrame([(int(x),) for x in part], "item long") for part in (ITEMS[:500], ITEMS[500:900]))
    both, x, y = dyadic.build(a.unionByName(b), s), dyadic.build(a, s), dyadic.build(b, s)
    assert dyadic.subtract(both, dyadic.merge(x, y)).isEmpty()
    assert dyadic.subtract(dyadic.subtract(both, y), x).isEmpty()


def test_exact_levels_and_min_never_low():
    s = dyadic.params("min", 16, 0.2)
    c = filled(s)
    for level in (16, 14, 8, 4, 0):
        nodes = np.unique(ITEMS >> level)
        truth = np.bincount(ITEMS >> level, minlength=int(nodes.max()) + 1)[nodes]
        got = c.estimates(level, nodes)
        assert (got == truth).all() if level >= s.lowest_exact else (got >= truth).all()


def test_signed_estimates_are_unbiased():
    node, errors = int(np.bincount(ITEMS).argmax()), []
    for seed in range(40):
        s = dyadic.Sketch("signed", 16, 16, 1, seed)
        errors.append(filled(s, ITEMS[:2000]).estimates(0, [node])[0] - (ITEMS[:2000] == node).sum())
    assert abs(np.mean(errors)) <= 4 * np.std(errors) / np.sqrt(40) + 1


def test_rank_and_edges():
    c = filled(dyadic.params("signed", 16, 0.02))
    for x in (0, 1, 77, 3000, 65535, 65536):
        assert abs(c.rank(x) - (ITEMS < x).sum()) <= 0.02 * len(ITEMS)


def test_hash_expressions_equal_numpy(spark):
    import duckdb

    k = hashing.coefficients(3, 2, 1)
    xs = [0, 1, 65535, 65536, 2**32 - 1]
    sql = f"select {hashing.bucket_sql('x', '97')}, {hashing.sign_sql('x')} from (values {', '.join(f'(cast({x} as bigint))' for x in xs)}) t(x), (values ({', '.join(f'cast({v} as bigint)' for v in k)})) c(a, b, c3, c2, c1, c0)"
    want = list(zip(hashing.bucket(np.array(xs), 97, k).tolist(), hashing.sign(np.array(xs), k).tolist()))
    assert [tuple(map(int, r)) for r in spark.sql(hashing.spark_sql(sql)).collect()] == want
    assert [tuple(map(int, r)) for r in duckdb.connect().execute(sql).fetchall()] == want


def test_sizes():
    assert dyadic.params("signed", 24, 0.01).w == 490 and dyadic.params("min", 24, 0.01).w == 2400
    assert dyadic.params("signed", 24, 0.01, theory=True).d % 2 == 1
    for kb in (16, 64, 256):
        assert 0.4 * kb * 1024 < dyadic.sized("signed", 24, kb, 7).bytes <= kb * 1024


def test_signed_beats_min_at_equal_space():
    items = np.random.default_rng(4).integers(0, 1 << 24, 30_000)
    err = {}
    for kind in ("signed", "min"):
        err[kind] = np.mean([worst(filled(dyadic.sized(kind, 24, 32, 7, seed), items), 0.05, items) for seed in range(3)])
    assert err["signed"] < err["min"]
