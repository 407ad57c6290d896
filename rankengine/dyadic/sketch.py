"""Turnstile quantiles: one frequency sketch for each level of a dyadic hierarchy.

Level i has the nodes item >> i. Levels with few nodes keep exact counts; the others keep d rows
of w counters. Three kinds differ in a counter's estimate: `signed` (median of the rows'
sign * counter, unbiased), `min` (smallest counter, never too low), `subset` (sums over random
halves of the nodes, averaged in groups, median of the groups).

Counters are a relation and linear: insertions and deletions add, unions add. Building them is
one partial aggregation; queries need the counters only.
"""

from __future__ import annotations

from dataclasses import dataclass
from decimal import Decimal
from math import ceil, log2, sqrt

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..domain import fractions
from . import hashing


@dataclass(frozen=True)
class Sketch:
    """Sizes and seed of a sketch; equal ones have comparable counters."""

    kind: str
    log_u: int
    w: int
    d: int
    seed: int = 1
    groups: int = 1  # of `subset`: the d rows are averaged in so many groups

    @property
    def lowest_exact(self) -> int:
        """Levels from this one up have at most as many nodes as a sketch has counters."""
        return max(0, self.log_u - int(log2(self.w * self.d)))

    @property
    def sketched(self) -> range:
        return range(self.lowest_exact)

    @property
    def bytes(self) -> int:
        """4 bytes for each counter, sketched or exact."""
        exact = sum(2 ** (self.log_u - i) for i in range(self.lowest_exact, self.log_u + 1))
        return 4 * (self.w * self.d * self.lowest_exact + exact)


def params(kind: str, log_u: int, eps: float, d: int = 7, theory: bool = False, seed: int = 1) -> Sketch:
    """The practical sizes, or for `signed` and `theory` those of the proof."""
    if kind == "signed" and theory:
        spread = log2(log_u / eps)
        d = int(ceil(spread)) | 1
        return Sketch(kind, log_u, ceil(sqrt(log_u * spread) / eps), d, seed)
    if kind == "signed":
        return Sketch(kind, log_u, ceil(sqrt(log_u) / eps), d, seed)
    if kind == "min":
        return Sketch(kind, log_u, ceil(log_u / eps), d, seed)
    if kind == "subset":
        groups = 5
        each = ceil(log_u**2 / eps**2 / 16) if theory else ceil(1 / eps**2)
        return Sketch(kind, log_u, 1, groups * each, seed, groups)
    raise ValueError(f"no such kind of sketch: {kind}")


def sized(kind: str, log_u: int, kilobytes: float, d: int, seed: int = 1) -> Sketch:
    """A sketch of about so many kilobytes."""
    low, high = 1, max(2, int(kilobytes * 256))
    while low < high:
        m = (low + high + 1) // 2
        if Sketch(kind, log_u, m, d, seed).bytes <= kilobytes * 1024:
            low = m
        else:
            high = m - 1
    return Sketch(kind, log_u, low, d, seed)


def compact(updates: DataFrame, item: str = "item", delta: str | None = None) -> DataFrame:
    """(item, c): the net change of each item, which makes the hash work follow distinct items."""
    c = F.sum(delta) if delta else F.count("*")
    return updates.where(F.col(item).isNotNull()).groupBy(F.col(item).cast("long").alias("item")).agg(c.cast("long").alias("c")).where("c <> 0")


def levels(items: DataFrame, log_u: int) -> DataFrame:
    """(level, node, c) of all nodes of the hierarchy that occur."""
    deep = items.select(F.explode(F.sequence(F.lit(0), F.lit(log_u))).alias("level"), "item", "c")
    return deep.groupBy("level", F.expr("shiftright(item, level)").alias("node")).agg(F.sum("c").cast("long").alias("c"))


def _coefficients(spark, sketch: Sketch) -> DataFrame:
    rows = [(l, r, *hashing.coefficients(sketch.seed, l, r)) for l in sketch.sketched for r in range(sketch.d)]
    return spark.createDataFrame(rows, "level int, row int, a long, b long, c3 long, c2 long, c1 long, c0 long")


def build(updates: DataFrame, sketch: Sketch, item: str = "item", delta: str | None = None) -> DataFrame:
    """counters(level, row, bucket, c): sketched levels by hash, exact ones with row -1 and the node as bucket."""
    items = compact(updates, item, delta)
    exact = items.select(F.explode(F.sequence(F.lit(sketch.lowest_exact), F.lit(sketch.log_u))).alias("level"), "item", "c")
    exact = exact.groupBy("level", F.lit(-1).alias("row"), F.expr("shiftright(item, level)").alias("bucket")).agg(F.sum("c").cast("long").alias("c"))
    if not sketch.lowest_exact:
        return exact.where("c <> 0")
    nodes = items.join(F.broadcast(_coefficients(items.sparkSession, sketch)))  # a bounded table of level x row
    nodes = nodes.withColumn("node", F.expr("shiftright(item, level)"))
    bucket = F.expr(hashing.spark_sql(hashing.bucket_sql("node", str(2 if sketch.kind == "subset" else sketch.w))))
    if sketch.kind == "signed":
        amount = F.col("c") * F.expr(hashing.spark_sql(hashing.sign_sql("node")))
    else:
        amount = F.col("c")
    hashed = nodes.select("level", "row", bucket.cast("long").alias("bucket"), amount.alias("c"))
    if sketch.kind == "subset":
        hashed = hashed.where("bucket = 1")
    sums = hashed.groupBy("level", "row", "bucket").agg(F.sum("c").cast("long").alias("c"))
    return sums.unionByName(exact).where("c <> 0")


def build_arrow(updates: DataFrame, sketch: Sketch, item: str = "item", delta: str | None = None) -> DataFrame:
    """The same counters by numpy in each partition: better where distinct items are about as many as rows."""
    import pandas as pd

    rows = updates.where(F.col(item).isNotNull()).select(F.col(item).cast("long").alias("item"), (F.col(delta) if delta else F.lit(1)).cast("long").alias("c"))

    def kernel(frames):
        state = Counters(sketch)
        for f in frames:
            state.add(f["item"].to_numpy(), f["c"].to_numpy())
        yield pd.DataFrame(list(state.rows()), columns=["level", "row", "bucket", "c"]).astype({"level": "int32", "row": "int32", "bucket": "int64", "c": "int64"})

    return rows.mapInPandas(kernel, "level int, row int, bucket long, c long").groupBy("level", "row", "bucket").agg(F.sum("c").cast("long").alias("c")).where("c <> 0")


def merge(*counters: DataFrame) -> DataFrame:
    both = counters[0]
    for c in counters[1:]:
        both = both.unionByName(c)
    return both.groupBy("level", "row", "bucket").agg(F.sum("c").cast("long").alias("c")).where("c <> 0")


def subtract(a: DataFrame, b: DataFrame) -> DataFrame:
    return merge(a, b.withColumn("c", -F.col("c")))


def node_estimates(counters: DataFrame, nodes: DataFrame, sketch: Sketch) -> DataFrame:
    """(level, node, estimate) of the asked (level, node) rows, by joins with the counters."""
    spark = counters.sparkSession
    asked = nodes.select("level", "node").distinct()
    exact = asked.where(F.col("level") >= sketch.lowest_exact).join(counters.where("row = -1").select("level", F.col("bucket").alias("node"), "c"), ["level", "node"], "left").select("level", "node", F.coalesce("c", F.lit(0)).alias("estimate"))
    probes = asked.join(F.broadcast(_coefficients(spark, sketch)), "level")
    bucket = F.expr(hashing.spark_sql(hashing.bucket_sql("node", str(sketch.w)))).cast("long")
    sign = F.expr(hashing.spark_sql(hashing.sign_sql("node"))) if sketch.kind == "signed" else F.lit(1)
    found = probes.select("level", "node", "row", bucket.alias("bucket"), sign.alias("sign")).join(counters.where("row >= 0"), ["level", "row", "bucket"], "left")
    value = F.coalesce(F.col("c"), F.lit(0)) * F.col("sign")
    if sketch.kind == "signed":
        estimate = F.get(F.sort_array(F.collect_list(value)), F.lit(sketch.d // 2))
    else:
        estimate = F.min(value)
    hashed = found.groupBy("level", "node").agg(estimate.cast("long").alias("estimate"))
    return exact.select("level", "node", F.col("estimate").cast("long")).unionByName(hashed)


def pieces(spark, probes: list[int], log_u: int) -> DataFrame:
    """(x, level, node): the dyadic pieces of [0, x) for each probe."""
    frame = spark.createDataFrame([(int(x),) for x in probes], "x long")
    deep = frame.select("x", F.explode(F.sequence(F.lit(0), F.lit(log_u))).alias("level"))
    return deep.where(F.expr("shiftright(x, level) % 2 = 1")).withColumn("node", F.expr("shiftright(x, level) - 1"))


def rank(counters: DataFrame, probes: list[int], sketch: Sketch) -> DataFrame:
    """(x, estimate) of how many elements are smaller than x."""
    parts = pieces(counters.sparkSession, probes, sketch.log_u)
    sums = parts.join(node_estimates(counters, parts, sketch), ["level", "node"]).groupBy("x").agg(F.sum("estimate").cast("long").alias("estimate"))
    return counters.sparkSession.createDataFrame([(int(x),) for x in probes], "x long").join(sums, "x", "left").select("x", F.coalesce("estimate", F.lit(0)).alias("estimate"))


def level_variance(counters: DataFrame, sketch: Sketch) -> DataFrame:
    """(level, f2, variance): median over the rows of the sum of squared counters, and that by w."""
    squares = counters.where("row >= 0").groupBy("level", "row").agg(F.sum(F.col("c").cast("decimal(19,0)") * F.col("c").cast("decimal(19,0)")).alias("s"))
    middle = F.get(F.sort_array(F.collect_list("s")), F.lit(sketch.d // 2))
    return squares.groupBy("level").agg(middle.cast("long").alias("f2")).withColumn("variance", F.col("f2") / F.lit(float(sketch.w)))


def _sums(at: np.ndarray, c: np.ndarray, size: int) -> np.ndarray:
    """Sums of c by place; beyond 2^53 doubles would round."""
    if len(c) and int(np.abs(c).max()) * len(c) >= 1 << 53:
        out = np.zeros(size, np.int64)
        np.add.at(out, at, c)
        return out
    return np.bincount(at, weights=c, minlength=size).astype(np.int64)


class Counters:
    """The counters as arrays: for queries once they are small, and as the kernel of `build_arrow`."""

    def __init__(self, sketch: Sketch):
        self.sketch = sketch
        self.hashed = {l: np.zeros((sketch.d, sketch.w if sketch.kind != "subset" else 2), np.int64) for l in sketch.sketched}
        self.exact = {l: np.zeros(1 << (sketch.log_u - l), np.int64) for l in range(sketch.lowest_exact, sketch.log_u + 1)}
        self.beyond: dict[tuple[int, int], int] = {}  # exact counts of nodes past the universe, which only `rows` gives

    @classmethod
    def of(cls, counters: DataFrame, sketch: Sketch) -> "Counters":
        """Collects a sketch: its size is fixed by w, d and log_u, whatever the data."""
        out = cls(sketch)
        for level, row, bucket, c in counters.select("level", "row", "bucket", "c").toPandas().itertuples(index=False):
            if row < 0:
                out.exact[level][bucket] = c
            else:
                out.hashed[level][row, bucket] = c
        return out

    def add(self, items: np.ndarray, c: np.ndarray) -> None:
        s = self.sketch
        inside = items < 1 << s.log_u
        for l, counts in self.exact.items():
            counts += _sums(items[inside] >> l, c[inside], len(counts))
            nodes, at = np.unique(items[~inside] >> l, return_inverse=True)
            for v, k in zip(nodes.tolist(), _sums(at, c[~inside], len(nodes)).tolist()):
                self.beyond[l, v] = self.beyond.get((l, v), 0) + k
        for l, counts in self.hashed.items():
            nodes = items >> l
            for r in range(s.d):
                k = hashing.coefficients(s.seed, l, r)
                at = hashing.bucket(nodes, counts.shape[1], k)
                counts[r] += _sums(at, c * hashing.sign(nodes, k) if s.kind == "signed" else c, counts.shape[1])
        if s.kind == "subset":
            for counts in self.hashed.values():
                counts[:, 0] = 0

    def rows(self):
        for l, counts in self.hashed.items():
            for r, b in zip(*np.nonzero(counts)):
                yield l, int(r), int(b), int(counts[r, b])
        for l, counts in self.exact.items():
            for b in np.nonzero(counts)[0]:
                yield l, -1, int(b), int(counts[b])
        for (l, v), k in self.beyond.items():
            if k:
                yield l, -1, v, k

    @property
    def n(self) -> int:
        return int(self.exact[self.sketch.log_u][0])

    def estimates(self, level: int, nodes: np.ndarray) -> np.ndarray:
        nodes = np.asarray(nodes, np.int64)
        if level in self.exact:
            return self.exact[level][nodes].astype(np.float64)
        s, counts = self.sketch, self.hashed[level]
        keys = [hashing.coefficients(s.seed, level, r) for r in range(s.d)]
        if s.kind == "subset":
            # A random half has the node or not; twice its count less all, with that sign, is unbiased.
            each = np.array([(2 * counts[r, 1] - self.n) * np.where(hashing.bucket(nodes, 2, k) == 1, 1, -1) for r, k in enumerate(keys)], np.float64)
            return np.median(each.reshape(s.groups, -1, len(nodes)).mean(axis=1), axis=0)
        found = np.array([counts[r, hashing.bucket(nodes, s.w, k)] * (hashing.sign(nodes, k) if s.kind == "signed" else 1) for r, k in enumerate(keys)])
        return np.median(found, axis=0) if s.kind == "signed" else found.min(axis=0).astype(np.float64)

    def rank(self, x: int) -> float:
        if x >= 1 << self.sketch.log_u:
            return float(self.n)
        return float(sum(self.estimates(l, [(x >> l) - 1])[0] for l in range(self.sketch.log_u) if (x >> l) & 1))

    def quantiles(self, phis, estimates=None) -> list[int]:
        """Descent from the root for all fractions at once: right iff the left child's rank fits below phi * n."""
        estimates = estimates or self.estimates
        target = np.array([int(Decimal(str(p)) * self.n) for p in phis], np.float64)
        node, before = np.zeros(len(target), np.int64), np.zeros(len(target))
        for l in range(self.sketch.log_u - 1, -1, -1):
            left = estimates(l, node * 2)
            right = before + left <= target
            before = np.where(right, before + left, before)
            node = node * 2 + right
        return node.tolist()


#: Bytes of a sketch up to which its counters are collected for a query.
COLLECT_BYTES = 64 << 20


def query(counters: DataFrame, phis, sketch: Sketch, collect_bytes: int = COLLECT_BYTES) -> DataFrame:
    """(phi, value) by descent: over the collected counters, or by joins with those of a large sketch."""
    phis = fractions(phis)
    if sketch.bytes > collect_bytes and sketch.kind != "subset":
        values = _descend(counters, phis, sketch)
    else:
        state = Counters.of(counters, sketch)
        values = state.quantiles(phis) if state.n > 0 else []
    return counters.sparkSession.createDataFrame(list(zip(phis, values)), "phi decimal(18,9), value long")


def _descend(counters: DataFrame, phis, sketch: Sketch) -> list[int]:
    """One join for each level; what meets at the driver is a node for each fraction."""
    spark = counters.sparkSession
    total = counters.where((F.col("level") == sketch.log_u) & (F.col("row") == -1)).agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n")).first()["n"]
    if total <= 0:
        return []
    target, nodes, before = [int(Decimal(str(p)) * total) for p in phis], [0] * len(phis), [0] * len(phis)
    for level in range(sketch.log_u - 1, -1, -1):
        asked = spark.createDataFrame([(level, 2 * v) for v in set(nodes)], "level int, node long")
        left = {r["node"]: r["estimate"] for r in node_estimates(counters.where(F.col("level") == level), asked, sketch).collect()}
        for k, v in enumerate(nodes):
            right = before[k] + left[2 * v] <= target[k]
            before[k] += left[2 * v] if right else 0
            nodes[k] = 2 * v + right
    return nodes
