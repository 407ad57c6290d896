"""Deterministic digest over a dyadic universe: counts on nodes, light sibling pairs folded into parents.

Subtrees under one node of a middle level are folded independently, several in a task; the few
levels above it are folded once over one row for each of those nodes.
"""

from __future__ import annotations

from math import ceil

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..domain import phi_frame

NODES = "level int, node long, c long"


def fold(level: np.ndarray, node: np.ndarray, c: np.ndarray, top: int, threshold: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Fold from the bottom up to level `top`: a pair and its parent move up while they count at most `threshold`."""
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    order = np.argsort(level, kind="stable")
    level, node, c = level[order], node[order], c[order]
    carry_node, carry_c = np.empty(0, np.int64), np.empty(0, np.int64)
    for l in range(int(level.min()) if len(level) else 0, top):
        own = level == l
        ids = np.concatenate((carry_node, node[own]))
        counts = np.concatenate((carry_c, c[own]))
        here, of = np.unique(ids, return_inverse=True)
        total = np.bincount(of, weights=counts, minlength=len(here)).astype(np.int64)
        parent, group = np.unique(here >> 1, return_inverse=True)
        up = np.bincount(group, weights=total, minlength=len(parent)).astype(np.int64)
        # Counts that an earlier digest left on the parent weigh in as well.
        mine = (level == l + 1)
        held = dict(zip(node[mine].tolist(), c[mine].tolist()))
        full = up + np.array([held.get(p, 0) for p in parent.tolist()], np.int64)
        light = full <= threshold
        stays = ~light[group]
        out.append((np.full(int(stays.sum()), l), here[stays], total[stays]))
        carry_node, carry_c = parent[light], up[light]
    own = level >= top
    ids, counts = np.concatenate((carry_node, node[own])), np.concatenate((carry_c, c[own]))
    here, of = np.unique(ids, return_inverse=True)
    out.append((np.full(len(here), top), here, np.bincount(of, weights=counts, minlength=len(here)).astype(np.int64)))
    return tuple(np.concatenate(x) for x in zip(*out))


def factor(log_u: int, eps: float) -> int:
    return ceil(log_u / eps)


def build(df: DataFrame, item: str, log_u: int, eps: float, middle: int = 18, weight: str | None = None) -> DataFrame:
    """(level, node, c) of the digest of all items."""
    rows, amount = df.where(F.col(item).isNotNull()), (F.sum(weight) if weight else F.count("*")).cast("long")
    n = rows.agg(F.coalesce(amount, F.lit(0)).alias("n")).first()["n"]  # before the shuffle by item
    counted = rows.groupBy(F.col(item).cast("long").alias("node")).agg(amount.alias("c")).withColumn("level", F.lit(0))
    return compress(counted.select("level", "node", "c"), log_u, eps, middle, n)


def compress(nodes: DataFrame, log_u: int, eps: float, middle: int = 18, n: int | None = None) -> DataFrame:
    n = nodes.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n")).first()["n"] if n is None else n
    threshold = n // factor(log_u, eps)
    middle = min(middle, log_u)

    def low(rows: pd.DataFrame) -> pd.DataFrame:
        l, v, c = fold(rows["level"].to_numpy(), rows["node"].to_numpy(), rows["c"].to_numpy(), middle, threshold)
        return pd.DataFrame({"level": l, "node": v, "c": c}).astype({"level": "int32"})

    def high(rows: pd.DataFrame) -> pd.DataFrame:
        l, v, c = fold(rows["level"].to_numpy(), rows["node"].to_numpy(), rows["c"].to_numpy(), log_u, threshold)
        return pd.DataFrame({"level": l, "node": v, "c": c}).astype({"level": "int32"})

    below = nodes.where(F.col("level") < middle)
    # Whole subtrees, a few or many to a task: at most 2^middle nodes of one subtree, and about a million rows.
    tasks = min(1 << (log_u - middle), n // 1_000_000 + 8)
    root = F.pmod(F.xxhash64(F.expr(f"shiftright(node, {middle} - level)")), F.lit(tasks))
    done = below.withColumn("root", root).groupBy("root").applyInPandas(low, NODES)
    above = done.where(F.col("level") == middle).unionByName(nodes.where(F.col("level") >= middle))
    top = above.groupBy().applyInPandas(high, NODES)  # at most 2^(log_u - middle) nodes
    return done.where(F.col("level") < middle).unionByName(top).where("c > 0")


def merge(a: DataFrame, b: DataFrame, log_u: int, eps: float) -> DataFrame:
    """Digests of disjoint data: counts add, then fold again."""
    both = a.unionByName(b).groupBy("level", "node").agg(F.sum("c").alias("c"))
    return compress(both, log_u, eps)


def query(digest: DataFrame, phis) -> DataFrame:
    """(phi, value): nodes by right end, then size; the right end where the prefix count passes phi * n."""
    right = F.expr("shiftleft(node + 1, level) - 1")
    w = Window.partitionBy(F.lit(0)).orderBy("right", "level")  # a digest's nodes, not the data
    prefix = digest.withColumn("right", right).withColumn("upto", F.sum("c").over(w)).withColumn("n", F.sum("c").over(Window.partitionBy(F.lit(0))))
    position = F.floor(F.col("phi") * F.col("n"))
    return prefix.join(F.broadcast(phi_frame(digest.sparkSession, phis)), (position < F.col("upto")) & (position >= F.col("upto") - F.col("c"))).select("phi", F.col("right").alias("value"))
