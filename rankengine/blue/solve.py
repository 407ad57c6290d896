"""Best linear unbiased estimates over a truncated dyadic tree, in time linear in the tree.

The estimates of a node and of its two halves must agree, and a root with an exact count fixes
the total of its subtree. Weighted least squares under these constraints is solved by one pass
up (weights), one down (sums over paths), one up and one down (values), never by a matrix.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from ..domain import fractions
from ..dyadic.sketch import Counters, Sketch

TREE = "root long, level int, node long, is_leaf boolean, y double, var double"


@dataclass
class Solution:
    lam: dict
    pi: dict
    z: dict
    f: dict
    x: dict
    delta: object


def solve(children: dict, y: dict, var: dict, root, one=1.0) -> Solution:
    """`children`: node -> (left, right) of inner nodes; the root's y is exact. `one` may be a Fraction."""
    order = [root]
    for v in order:
        order += children.get(v, ())
    inner = lambda v: v in children
    beta: dict = {}
    for v in reversed(order):
        own = one * 0 if v == root else one / var[v]
        if inner(v):
            a, b = (beta[c] for c in children[v])
            beta[v] = a * b / (a + b) + own
        else:
            beta[v] = own
    lam, pi = {root: one}, {}
    path = {root: one * 0}  # sum of y / var from below the root down to the node
    for v in order:
        if v != root:
            path[v] += y[v] / var[v]
        if inner(v):
            a, b = children[v]
            total = beta[a] + beta[b]
            lam[a], lam[b] = lam[v] * beta[b] / total, lam[v] * beta[a] / total
            path[a] = path[b] = path[v]
    for v in order:
        pi[v] = beta[v] * lam[v]
    z: dict = {}
    for v in reversed(order):
        z[v] = z[children[v][0]] + z[children[v][1]] if inner(v) else lam[v] * path[v]
    if not inner(root):
        return Solution(lam, pi, z, {root: one * 0}, {root: y[root]}, one * 0)
    delta = (z[root] - y[root] * pi[children[root][0]]) / lam[root]
    x, f = {root: y[root]}, {root: one * 0}
    for v in order:
        for c in children.get(v, ()):
            x[c] = (z[c] - lam[c] * f[v] - lam[c] * delta) / pi[c]
            f[c] = f[v] + x[c] / var[c]
    return Solution(lam, pi, z, f, x, delta)


def dense(children: dict, y: dict, var: dict, root) -> dict:
    """The same estimates by constrained least squares with matrices: for tests on small trees."""
    leaves, under = [], {}
    order = [root]
    for v in order:
        order += children.get(v, ())
    for v in reversed(order):
        if v in children:
            under[v] = under[children[v][0]] + under[children[v][1]]
        else:
            under[v] = [v]
            leaves.append(v)
    at = {v: k for k, v in enumerate(leaves)}
    rows = [v for v in order if v != root]
    a = np.zeros((len(rows), len(leaves)))
    for i, v in enumerate(rows):
        a[i, [at[u] for u in under[v]]] = 1
    w = np.diag([1 / float(var[v]) for v in rows])
    n = len(leaves)
    system = np.zeros((n + 1, n + 1))
    system[:n, :n], system[:n, n], system[n, :n] = a.T @ w @ a, 1, 1
    right = np.append(a.T @ w @ np.array([float(y[v]) for v in rows]), float(y[root]))
    x = np.linalg.lstsq(system, right, rcond=None)[0][:n]
    return {v: float(sum(x[at[u]] for u in under[v])) for v in order}


def truncate(state: Counters, variance: dict[int, float], eps: float, eta: float = 0.1) -> pd.DataFrame:
    """The tree below the lowest exact level: a node opens while its estimate is over eta * eps * n."""
    sketch, limit = state.sketch, eta * eps * state.n
    top = sketch.lowest_exact
    nodes = np.arange(1 << (sketch.log_u - top))
    values = state.estimates(top, nodes)
    frame = [pd.DataFrame({"root": nodes, "level": top, "node": nodes, "y": values, "var": 0.0})]
    front, roots, opened = nodes[values > limit], nodes[values > limit], {(top, int(v)) for v in nodes[values > limit]}
    for level in range(top - 1, -1, -1):
        if not len(front):
            break
        nodes = np.repeat(front * 2, 2) + np.tile([0, 1], len(front))
        roots = np.repeat(roots, 2)
        values = state.estimates(level, nodes)
        var = variance.get(level, 0.0) or 1e-9  # an empty level is exact zero
        frame.append(pd.DataFrame({"root": roots, "level": level, "node": nodes, "y": values, "var": var}))
        keep = (values > limit) & (level > 0)
        opened |= {(level, int(v)) for v in nodes[keep]}
        front, roots = nodes[keep], roots[keep]
    tree = pd.concat(frame, ignore_index=True)
    tree["is_leaf"] = [(l, v) not in opened for l, v in zip(tree["level"].tolist(), tree["node"].tolist())]
    return tree[["root", "level", "node", "is_leaf", "y", "var"]]


def solve_subtree(rows: pd.DataFrame) -> pd.DataFrame:
    """x of each node of one root's subtree."""
    known = {(l, v): (leaf, y, s) for l, v, leaf, y, s in zip(rows["level"], rows["node"], rows["is_leaf"], rows["y"], rows["var"])}
    root = max(known, key=lambda k: k[0])
    children = {k: ((k[0] - 1, 2 * k[1]), (k[0] - 1, 2 * k[1] + 1)) for k, (leaf, _, _) in known.items() if not leaf}
    s = solve(children, {k: v[1] for k, v in known.items()}, {k: v[2] for k, v in known.items()}, root)
    out = rows.copy()
    out["x"] = [s.x[(l, v)] for l, v in zip(rows["level"], rows["node"])]
    return out


def tree(counters: DataFrame, sketch: Sketch, eps: float, eta: float = 0.1) -> DataFrame:
    """The truncated tree as a relation; its size follows 1 / (eta * eps), not the data."""
    from ..dyadic.sketch import level_variance

    variance = {r["level"]: r["variance"] for r in level_variance(counters, sketch).collect()}
    frame = truncate(Counters.of(counters, sketch), variance, eps, eta)
    return counters.sparkSession.createDataFrame(frame.astype({"level": "int32"}), TREE)


def estimates(tree: DataFrame) -> DataFrame:
    """Adds x, each subtree solved on its own."""
    return tree.groupBy("root").applyInPandas(solve_subtree, TREE + ", x double")


def query(counters: DataFrame, phis, sketch: Sketch, eps: float, eta: float = 0.1) -> DataFrame:
    """(phi, value): the descent on reconciled estimates; below a leaf of the tree it uses the raw ones."""
    phis = fractions(phis)
    state = Counters.of(counters, sketch)
    if state.n <= 0:
        return counters.sparkSession.createDataFrame([], "phi decimal(18,9), value long")
    solved = {(r["level"], r["node"]): r["x"] for r in estimates(tree(counters, sketch, eps, eta)).collect()}
    values = state.quantiles(phis, reconciled(state, solved))
    return counters.sparkSession.createDataFrame(list(zip(phis, values)), "phi decimal(18,9), value long")


def reconciled(state: Counters, solved: dict):
    """Estimates of nodes that prefer the solved value."""
    def look(level: int, nodes: np.ndarray) -> np.ndarray:
        raw = state.estimates(level, nodes)
        return np.array([solved.get((level, int(v)), r) for v, r in zip(nodes, raw)])

    return look

