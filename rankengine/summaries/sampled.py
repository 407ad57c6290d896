"""Randomized insert-only summaries: sample-and-halve buffers, weighted collapse, uniform samples.

Randomness is a keyed hash of (seed, position), so a retried task gives the same summary.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from decimal import Decimal
from math import ceil, comb, log, log2, sqrt

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import band


def _hash(*parts) -> np.ndarray:
    """64 mixed bits of some integers or integer arrays."""
    h = np.uint64(0x9E3779B97F4A7C15)
    with np.errstate(over="ignore"):
        for p in parts:
            h = (np.asarray(p).astype(np.uint64) + h) * np.uint64(0xBF58476D1CE4E5B9)
            h = (h ^ (h >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
            h = h ^ (h >> np.uint64(32))
    return h


def params(eps: float) -> tuple[int, int, int]:
    """(h, b, s): levels of the merge tree, buffers, and elements in each."""
    h = max(1, ceil(log2(1 / eps)))
    return h, h + 1, max(1, ceil(1 / eps * sqrt(log2(1 / eps))))


def fixed_bytes(eps: float) -> int:
    """Space of the sample-and-halve summary at 4 bytes for each buffered element; it never grows."""
    _, b, s = params(eps)
    return 4 * b * s


@dataclass
class Weighted:
    """Values with weights: what every sampled summary answers from."""

    values: np.ndarray
    weights: np.ndarray

    def query(self, phis, n: int) -> list:
        if not len(self.values):
            return [None for _ in phis]
        order = np.argsort(self.values, kind="stable")
        values, weights = self.values[order], self.weights[order]
        before = np.cumsum(weights) - weights
        return [values[int(np.argmin(np.abs(before - float(Decimal(str(p)) * n))))] for p in phis]

    def rank(self, x) -> int:
        return int(self.weights[self.values < x].sum())


@dataclass
class Halving:
    """Buffers of at most s elements; one of level l stands for 2^l elements of the stream each.

    Leaves take one random pick of each run of 2^l elements. When all buffers are full, two of
    the lowest level that has a pair merge: every second element of their union stays.
    """

    eps: float
    seed: int = 1
    n: int = 0
    buffers: list[tuple[int, np.ndarray]] = field(default_factory=list)
    part: int = 0
    pending: list = field(default_factory=list)  # values of the run that is not complete
    leaf: list = field(default_factory=list)
    leaf_level: int = 0
    merges: int = 0
    trace: list[tuple[int, bool]] = field(default_factory=list)  # (level, is leaf) of every buffer made

    def __post_init__(self):
        self.h, self.b, self.s = params(self.eps)

    def level(self, n: int | None = None) -> int:
        """Level at which leaves are filled once n elements have come."""
        n = self.n if n is None else n
        if n <= self.s * 2 ** (self.h - 1):
            return 0
        return max(0, ceil(log2(n / (self.s * 2 ** (self.h - 1)))))

    def insert(self, batch: np.ndarray) -> None:
        at = 0
        while at < len(batch):
            if not self.leaf and not self.pending:
                self.leaf_level = self.level(self.n + 1)
            run = 1 << self.leaf_level
            room = (self.s - len(self.leaf)) * run - len(self.pending)
            take = batch[at : at + room]
            at += len(take)
            whole = np.concatenate((np.array(self.pending, take.dtype), take)) if self.pending else take
            runs = len(whole) // run
            number = (self.n - len(self.pending)) // run + np.arange(runs)
            picks = (_hash(self.seed, self.part, self.leaf_level, number) % np.uint64(run)).astype(np.int64)
            self.leaf += list(whole[np.arange(runs) * run + picks])
            self.pending = list(whole[runs * run :])
            self.n += len(take)
            if len(self.leaf) >= self.s:
                self._close_leaf()

    def _close_leaf(self) -> None:
        values = np.array(self.leaf, dtype=None if not isinstance(self.leaf[0], str) else object)
        self.buffers.append((self.leaf_level, np.sort(values)))
        self.trace.append((self.leaf_level, True))
        self.leaf = []
        while len(self.buffers) >= self.b:
            self._merge_lowest()

    def _merge_lowest(self) -> None:
        levels = [l for l, _ in self.buffers]
        pairs = sorted(l for l in set(levels) if levels.count(l) > 1)
        if not pairs:
            # No pair: the two lowest meet at the higher level, the lower one thinned to its weight.
            pairs = sorted(levels)[:2]
            low = levels.index(pairs[0])
            self.buffers[low] = (pairs[1], self._thin(self.buffers[low][1], pairs[1] - pairs[0]))
            levels, pairs = [l for l, _ in self.buffers], [pairs[1]]
        l = pairs[0]
        i, j = [k for k, x in enumerate(levels) if x == l][:2]
        both = np.sort(np.concatenate((self.buffers[i][1], self.buffers[j][1])))
        coin = int(_hash(self.seed, self.part, 77, self.merges) & np.uint64(1))
        self.merges += 1
        for k in (j, i):
            self.buffers.pop(k)
        self.buffers.append((l + 1, both[coin::2]))
        self.trace.append((l + 1, False))

    def _thin(self, values: np.ndarray, levels: int) -> np.ndarray:
        step = 1 << levels
        offset = int(_hash(self.seed, self.part, 78, self.merges) % np.uint64(step))
        return values[min(offset, len(values) - 1) :: step]

    def weighted(self) -> Weighted:
        """An incomplete run is its elements; a leaf that isn't full is a buffer like others."""
        parts = [(v, np.full(len(v), 1 << l, np.int64)) for l, v in self.buffers]
        if self.leaf:
            parts.append((np.array(self.leaf), np.full(len(self.leaf), 1 << self.leaf_level, np.int64)))
        if self.pending:
            parts.append((np.array(self.pending), np.ones(len(self.pending), np.int64)))
        if not parts:
            return Weighted(np.empty(0), np.empty(0, np.int64))
        return Weighted(np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts]))

    def words(self) -> int:
        return self.b * self.s

    def absorb(self, other: Weighted, n: int) -> None:
        """Pool another summary's buffers by level, then halve until at most b are left."""
        for l in sorted(set(np.log2(other.weights).astype(int).tolist())):
            own = np.sort(other.values[other.weights == (1 << l)])
            for a in range(0, len(own), self.s):
                self.buffers.append((l, own[a : a + self.s]))
        self.n += n
        while len(self.buffers) > self.b:
            self._merge_lowest()


def census(trace: list[tuple[int, bool]]) -> dict[tuple[int, bool], int]:
    """How many buffers each level saw, leaves and merged ones apart."""
    out: dict[tuple[int, bool], int] = {}
    for key in trace:
        out[key] = out.get(key, 0) + 1
    return out


def collapse_params(eps: float, delta: float = 0.01, sampling: bool = True) -> tuple[int, int, int]:
    """(b, k, h): number and size of buffers and height at which sampling doubles, of least b * k.

    The tree of b buffers and height h has C(b + h - 2, h - 1) leaves; half of the error goes to
    the collapses, half to the sample.
    """
    best = None
    for b in range(2, 24):
        for h in range(2, 24):
            leaves = comb(b + h - 2, h - 1)
            share = 0.5 if sampling else 1.0
            k = ceil((h + 1) / (2 * share * eps))
            if sampling:
                k = max(k, ceil(log(2 / delta) / (2 * (0.5 * eps) ** 2 * leaves)))
            elif leaves * k < 1e12 * eps:
                continue
            if best is None or b * k < best[0] * best[1]:
                best = (b, k, h)
    return best


@dataclass
class Collapse:
    """Weighted buffers; all of the lowest level collapse into one of equally spaced positions."""

    eps: float
    delta: float = 0.01
    seed: int = 1
    sampling: bool = True
    part: int = 0
    n: int = 0
    rate: int = 1
    buffers: list[tuple[int, int, np.ndarray]] = field(default_factory=list)  # level, weight, values
    fill: list = field(default_factory=list)
    run: list = field(default_factory=list)
    collapses: int = 0

    def __post_init__(self):
        self.b, self.k, self.h = collapse_params(self.eps, self.delta, self.sampling)

    def insert(self, batch: np.ndarray) -> None:
        at = 0
        while at < len(batch):
            room = (self.k - len(self.fill)) * self.rate - len(self.run)
            take = batch[at : at + room]
            at += len(take)
            whole = np.concatenate((np.array(self.run, take.dtype), take)) if self.run else take
            runs = len(whole) // self.rate
            number = (self.n - len(self.run)) // self.rate + np.arange(runs)
            picks = (_hash(self.seed, self.part, 5, self.rate, number) % np.uint64(self.rate)).astype(np.int64)
            self.fill += list(whole[np.arange(runs) * self.rate + picks])
            self.run = list(whole[runs * self.rate :])
            self.n += len(take)
            if len(self.fill) >= self.k:
                height = max((l for l, _, _ in self.buffers), default=0)
                self.buffers.append((max(0, int(log2(self.rate))), self.rate, np.sort(np.array(self.fill))))
                self.fill = []
                if len(self.buffers) >= self.b:
                    self._collapse()
                height = max(l for l, _, _ in self.buffers)
                if self.sampling and height - log2(self.rate) >= self.h:
                    self.rate *= 2

    def _collapse(self) -> None:
        low = min(l for l, _, _ in self.buffers)
        own = [x for x in self.buffers if x[0] == low]
        if len(own) == 1:
            low = sorted(l for l, _, _ in self.buffers)[1]
            own = [x for x in self.buffers if x[0] <= low]
        rest = [x for x in self.buffers if x[0] > low]
        values = np.concatenate([v for _, _, v in own])
        weights = np.concatenate([np.full(len(v), w, np.int64) for _, w, v in own])
        order = np.argsort(values, kind="stable")
        values, upto = values[order], np.cumsum(weights[order])
        total = sum(w for _, w, _ in own)
        # Even total weights alternate between the two middle offsets, which keeps the bias out.
        offset = (total + 1) // 2 if total % 2 else total // 2 + (self.collapses & 1)
        self.collapses += 1
        # Full buffers give k positions; short ones, as after a merge, as many as their weight holds.
        count = max(1, round(int(upto[-1]) / total))
        at = np.searchsorted(upto, np.arange(count) * total + max(1, offset))
        self.buffers = [*rest, (low + 1, total, values[np.minimum(at, len(values) - 1)])]

    def weighted(self) -> Weighted:
        parts = [(v, np.full(len(v), w, np.int64)) for _, w, v in self.buffers]
        if self.fill:
            parts.append((np.array(self.fill), np.full(len(self.fill), self.rate, np.int64)))
        if self.run:
            parts.append((np.array(self.run), np.ones(len(self.run), np.int64)))
        if not parts:
            return Weighted(np.empty(0), np.empty(0, np.int64))
        return Weighted(np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts]))

    def words(self) -> int:
        return self.b * self.k


KINDS = {"halving": lambda eps, seed: Halving(eps, seed), "collapse": lambda eps, seed: Collapse(eps, seed=seed), "collapse_plain": lambda eps, seed: Collapse(eps, seed=seed, sampling=False)}


def summarize(values: np.ndarray, eps: float, kind: str = "halving", seed: int = 1):
    out = KINDS[kind](eps, seed)
    out.insert(values)
    return out


# ---------------------------------------------------------------- on Spark

def build(df: DataFrame, column: str, eps: float, kind: str = "halving", seed: int = 1, by: list[str] | None = None, order_by: list[str] | None = None, fan_in: int = 256, held: int = 400_000) -> DataFrame:
    """(by..., algo, eps, n, words, buffers): one summary of the column, or one for each group.

    Partitions summarise their own rows, group by group; a group's partial summaries meet in two
    levels, `fan_in` neighbouring partitions first, each of at most b * s values, so what is
    shuffled doesn't follow the number of rows. A partition that holds more than `held` values
    of many groups sends them and starts anew.
    """
    source = df.schema[column].dataType
    rows = df.select(*(by or []), F.col(column).alias("value"), *(order_by or [])).where(F.col("value").isNotNull())
    if order_by:
        rows = rows.repartition(1).sortWithinPartitions(*order_by)
    rows = rows.select(*(by or []), "value")
    buffer = T.StructType([T.StructField("weight", T.LongType()), T.StructField("vals", T.ArrayType(source))])
    keys = [df.schema[c] for c in by or []]
    names = [k.name for k in keys]
    out = T.StructType([*keys, T.StructField("algo", T.StringType()), T.StructField("eps", T.DoubleType()), T.StructField("n", T.LongType()), T.StructField("words", T.LongType()), T.StructField("buffers", T.ArrayType(buffer))])
    inner = T.StructType([T.StructField("part", T.IntegerType()), *out.fields])

    def frame(key: tuple, w: Weighted, n: int, words: int, part: int = 0) -> pd.DataFrame:
        plain = lambda v: v.item() if isinstance(v, np.generic) else v
        buffers = [(int(x), [plain(v) for v in np.sort(w.values[w.weights == x])]) for x in np.unique(w.weights)]
        return pd.DataFrame([dict(zip(names, key)) | {"part": part, "algo": kind, "eps": float(eps), "n": int(n), "words": int(words), "buffers": buffers}], columns=inner.fieldNames())

    def fresh(number: int):
        state = KINDS[kind](eps, seed)
        state.part = number
        return state

    def states(records: list[dict]) -> Iterator[tuple[Weighted, int]]:
        for r in records:
            parts = [b if isinstance(b, tuple) else (b["weight"], b["vals"]) for b in r["buffers"]]
            values = [np.asarray(list(v), dtype=object if v is not None and len(v) and isinstance(v[0], str) else None) for _, v in parts]
            if parts:
                yield Weighted(np.concatenate(values), np.repeat(np.array([w for w, _ in parts], np.int64), [len(v) for v in values])), int(r["n"])

    def join(records: list[dict], key: tuple, part: int = 0) -> pd.DataFrame:
        total = fresh(part + 1_000_000)
        if kind == "halving":
            for w, n in states(records):
                total.absorb(w, n)
            return frame(key, total.weighted(), total.n, total.words(), part)
        # Values of equal weight pool into full buffers; the lowest levels collapse until b are left.
        pooled: dict[int, list[np.ndarray]] = {}
        for w, n in states(records):
            for x in np.unique(w.weights):
                pooled.setdefault(int(x), []).append(w.values[w.weights == x])
            total.n += n
        for x, own in pooled.items():
            own = np.sort(np.concatenate(own))
            # Interleaved, not cut: every buffer is spread over all values.
            count = -(-len(own) // total.k)
            total.buffers += [(int(log2(x)), x, own[k::count]) for k in range(count)]
        while len(total.buffers) > total.b:
            if all(len(v) < total.k for _, _, v in total.buffers) or len({l for l, _, _ in total.buffers}) == len(total.buffers) and len(total.buffers) <= total.b + 2:
                break
            total._collapse()
        return frame(key, total.weighted(), total.n, total.words(), part)

    def leaves(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        found: dict[tuple, Halving | Collapse] = {}
        number = sent = 0

        def out() -> Iterator[pd.DataFrame]:
            yield pd.concat([frame(key, s.weighted(), s.n, s.words(), number // fan_in) for key, s in found.items()])

        for f in frames:
            if not len(f):
                continue
            number = int(f["pid"].iloc[0])
            for key, own in band.grouped(f, names):
                if key not in found:
                    # Partitions, and what one sends after another, draw differently.
                    found[key] = fresh(number + (sent << 32))
                found[key].insert(band._plain(own["value"]))
            if len(found) > 1 and sum(min(s.n, s.words()) for s in found.values()) > held:
                yield from out()
                found, sent = {}, sent + 1
        if found:
            yield from out()

    partial = rows.withColumn("pid", F.spark_partition_id()).mapInPandas(leaves, inner)
    if order_by:
        return partial.drop("part")
    some = partial.groupBy(*names, "part").applyInPandas(lambda key, rows: join(rows.to_dict("records"), tuple(key[:-1]), int(key[-1])), inner)
    return some.groupBy(*names).applyInPandas(lambda key, rows: join(rows.to_dict("records"), tuple(key)), inner).drop("part")


def query(summary: DataFrame, phis) -> DataFrame:
    """(by..., phi, value): the value whose estimated rank is nearest to phi * n."""
    from pyspark.sql import Window

    from ..domain import phi_frame

    by = [c for c in summary.columns if c not in ("algo", "eps", "n", "words", "buffers")]
    flat = summary.select(*by, "n", F.explode("buffers").alias("_b")).select(*by, "n", F.col("_b.weight").alias("_weight"), F.explode("_b.vals").alias("_v"))
    summed = flat.groupBy(*by, "n", "_v").agg(F.sum("_weight").alias("_w"))
    before = F.sum("_w").over(Window.partitionBy(*(by or [F.lit(0)])).orderBy("_v")) - F.col("_w")  # a summary's values, not the data
    joined = summed.withColumn("_before", before).crossJoin(F.broadcast(phi_frame(summary.sparkSession, phis)))
    # Equal values are one: the rank of a value is anything from before to before + w - 1.
    target = F.col("phi").cast("double") * F.col("n")
    far = F.greatest(F.col("_before") - target, target - (F.col("_before") + F.col("_w") - 1), F.lit(0.0))
    return joined.groupBy(*by, "phi").agg(F.min_by("_v", F.struct(far, "_v")).alias("value"))


def sample_size(eps: float) -> int:
    """Rows of a uniform sample that keeps all quantiles within eps with constant probability."""
    return ceil(1 / eps**2 * log(1 / eps) / 2)


def uniform(df: DataFrame, column: str, key: str, eps: float, seed: int = 1) -> DataFrame:
    """A uniform sample without replacement: the rows with the smallest keyed hash of their key."""
    h = F.pmod((F.col(key).cast("long") + seed) * 2654435761 % 4294967311 * 40503, F.lit(4294967311))
    return df.where(F.col(column).isNotNull()).select(F.col(key).alias("key"), F.col(column).alias("value"), h.alias("h")).orderBy("h", "key").limit(sample_size(eps)).select("key", "value")


def then_band(df: DataFrame, column: str, key: str, eps: float, seed: int = 1) -> DataFrame:
    """Half of the error for a uniform sample, half for a deterministic summary of it."""
    return band.build(uniform(df, column, key, eps / 2, seed), "value", eps / 2)
