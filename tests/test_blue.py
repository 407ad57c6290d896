from fractions import Fraction

import numpy as np
import pytest

from rankengine.blue import solve as blue
from rankengine.domain import grid
from rankengine.dyadic import sketch as dyadic

CHILDREN = {1: (2, 3), 2: (4, 5), 3: (6, 7), 5: (8, 9)}
Y = {1: 15, 2: 8, 4: 4, 5: 9, 8: 6, 9: 5, 3: 6, 6: 6, 7: 4}


def test_nine_node_example():
    s = blue.solve(CHILDREN, {k: Fraction(v) for k, v in Y.items()}, dict.fromkeys(Y, Fraction(2)), 1, Fraction(1))
    assert s.delta == Fraction(59, 62) and s.z[5] == Fraction(69, 62) * Fraction(1) + Fraction(66, 62)
    want = {1: 15, 2: 8.935, 3: 6.065, 4: 1.161, 5: 7.774, 6: 4.032, 7: 2.032, 8: 4.387, 9: 3.387}
    assert all(float(s.x[v]) == pytest.approx(x, abs=0.01) for v, x in want.items())
    for v, (a, b) in CHILDREN.items():
        assert s.x[v] == s.x[a] + s.x[b]


def random_tree(rng, size):
    children, leaves, number = {}, [1], 2
    while number < size:
        v = leaves.pop(rng.integers(len(leaves)))
        children[v] = (number, number + 1)
        leaves += [number, number + 1]
        number += 2
    nodes = range(1, number)
    return children, {v: float(rng.integers(0, 50)) for v in nodes}, {v: float(rng.integers(1, 9)) for v in nodes}


def test_equals_constrained_least_squares():
    rng = np.random.default_rng(1)
    for size in [1, 3, 5, 9, 21, 41] * 8:
        children, y, var = random_tree(rng, size)
        fast = blue.solve(children, y, var, 1).x
        if children:
            slow = blue.dense(children, y, var, 1)
            assert max(abs(fast[v] - slow[v]) for v in slow) < 1e-8
        else:
            assert fast == {1: y[1]}


def test_error_falls_and_tree_grows_as_eta_falls():
    items = np.minimum(np.random.default_rng(2).exponential(4000, 50_000).astype(np.int64), 65535)
    s, eps = np.sort(items), 0.1
    ratios, sizes = {0.1: [], 0.01: []}, {}
    for seed in range(4):
        sk = dyadic.params("signed", 16, eps, seed=seed)
        c = dyadic.Counters(sk)
        c.add(items, np.ones(len(items), np.int64))
        var = {l: float(np.median((h.astype(float) ** 2).sum(axis=1))) / sk.w for l, h in c.hashed.items()}

        def err(values):
            return np.mean([max(np.searchsorted(s, v) - float(p) * len(s), float(p) * len(s) - max(np.searchsorted(s, v), np.searchsorted(s, v, "right") - 1), 0) for p, v in zip(grid(eps), values)])

        raw = err(c.quantiles(grid(eps)))
        for eta in ratios:
            tree = blue.truncate(c, var, eps, eta)
            solved = {}
            for _, rows in tree.groupby("root"):
                out = blue.solve_subtree(rows)
                solved |= {(l, v): x for l, v, x in zip(out["level"], out["node"], out["x"])}
            ratios[eta].append(err(c.quantiles(grid(eps), blue.reconciled(c, solved))) / raw)
            sizes[eta] = len(tree)
    assert sizes[0.01] > sizes[0.1] and np.mean(ratios[0.01]) < 1 and np.mean(ratios[0.1]) < 1
