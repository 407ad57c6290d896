"""Rank-band summaries: deterministic quantiles of a stream of comparable values.

A summary is an ascending list of (value, g, d). The g up to a value count at most as many
elements as its rank plus one, and that sum plus d at least as many; g + d stays within
floor(2 eps n). A tuple whose g fits into its successor's band is dropped and adds its g there.
The last g belongs to an endless sentinel.

Three builders differ in when they drop tuples: `batch` sorts a buffer and merges it in one
scan, `heap` drops at most one tuple for each insertion, `theory` prunes periodically by
capacity bands. Summaries of parts merge: absolute rank errors add up.
"""

from __future__ import annotations

import bisect
import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field
from decimal import Decimal

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..domain import fractions, phi_frame


def capacity(eps: float, n: int) -> int:
    return int(Decimal(str(eps)) * 2 * n)


@dataclass
class Band:
    """State of a summary; `g` has one entry more than `values`, that of the sentinel."""

    eps: float
    n: int = 0
    values: np.ndarray = field(default_factory=lambda: np.empty(0, object))
    g: np.ndarray = field(default_factory=lambda: np.ones(1, np.int64))
    d: np.ndarray = field(default_factory=lambda: np.zeros(1, np.int64))
    peak_words: int = 0

    @property
    def cap(self) -> int:
        return capacity(self.eps, self.n)

    def note(self, extra: int = 0) -> None:
        self.peak_words = max(self.peak_words, 3 * (len(self.values) + 1) + extra)

    def prune(self, cap: int | None = None) -> None:
        """Greedy from the left: each kept tuple is the first whose band can't take what came before it.

        With prefix sums of g, tuple j ends a run that starts at s as soon as the next one's
        sum plus d exceeds the capacity over the sum before s; a running maximum finds it by
        binary search.
        """
        cap = self.cap if cap is None else cap
        sums = np.cumsum(self.g)
        reach = np.maximum.accumulate(sums + self.d)
        keep, before, last = [], 0, len(self.g) - 1
        at = 0
        while at <= last:
            stop = int(np.searchsorted(reach, cap + before, "right")) - 1
            stop = min(max(stop, at), last)
            keep.append(stop)
            before, at = int(sums[stop]), stop + 1
        keep = np.array(keep, np.int64)
        self.g = np.diff(sums[keep], prepend=0)
        self.d = self.d[keep]
        self.values = self.values[keep[keep < len(self.values)]]

    def insert_batch(self, batch: np.ndarray) -> None:
        """Sort a buffer, merge it with the list in one scan, drop what can be dropped."""
        if not len(batch):
            return
        batch = np.sort(batch, kind="stable")
        if len(self.values) == 0:
            self.values = self.values.astype(batch.dtype) if batch.dtype != object else self.values
        after = np.searchsorted(self.values, batch, side="right")  # the first greater tuple of the old list
        new_d = self.g[after] + self.d[after] - 1
        m, k = len(self.values), len(batch)
        place = after + np.arange(k)
        old = np.ones(m + k + 1, bool)
        old[place] = False
        g, d = np.ones(m + k + 1, np.int64), np.empty(m + k + 1, np.int64)
        g[old], d[old], d[place] = self.g, self.d, new_d
        values = np.empty(m + k, np.result_type(self.values, batch) if batch.dtype != object else object)
        values[old[:-1]], values[place] = self.values, batch
        self.values, self.g, self.d, self.n = values, g, d, self.n + k
        self.note(k)
        self.prune()

    def ranks(self) -> tuple[np.ndarray, np.ndarray]:
        """Smallest and largest 0-based rank of each value."""
        sums = np.cumsum(self.g[:-1])
        return sums - 1, sums + self.d[:-1] - 1

    def query(self, phis, rule: str = "midpoint") -> list:
        """One value for each fraction; None of an empty summary.

        `midpoint` takes the tuple whose rank interval is nearest to phi * n at its far end;
        `printed` takes the tuple before the first that may lie beyond the rank by half the
        widest band.
        """
        if not len(self.values):
            return [None for _ in phis]
        low, high = self.ranks()
        out = []
        widest = int((self.g + self.d).max())
        for phi in phis:
            if rule == "midpoint":
                target = float(Decimal(str(phi)) * self.n)
                out.append(self.values[int(np.argmin(np.maximum(np.abs(low - target), np.abs(high - target))))])
            else:
                rank = -int(-(Decimal(str(phi)) * self.n) // 1)
                beyond = np.nonzero(np.cumsum(self.g) + self.d > 1 + rank + widest / 2)[0]
                i = int(beyond[0]) if len(beyond) else len(self.values)
                out.append(self.values[min(max(i - 1, 0), len(self.values) - 1)])
        return out

    def rank(self, x) -> tuple[int, int]:
        """Bounds of the number of elements smaller than x."""
        i = int(np.searchsorted(self.values, x, "left"))
        low, high = self.ranks()
        least = int(low[i - 1]) + 1 if i else 0
        most = int(high[i]) if i < len(self.values) else self.n
        return least, max(least, most)

    def bounds(self, k: int) -> tuple:
        """Values that surely stand at or before, and at or after, sorted position k."""
        low, high = self.ranks()
        below, above = np.nonzero(high <= k)[0], np.nonzero(low >= k)[0]
        return (self.values[below[-1]] if len(below) else None), (self.values[above[0]] if len(above) else None)

    def check(self) -> bool:
        return bool((self.g[:-1] + self.d[:-1] <= max(1, self.cap)).all() and self.g.sum() == self.n + 1)


class HeapBand(Band):
    """Drops at most one tuple after each insertion: the new one, else the least of a lazy heap."""

    def insert_all(self, items) -> None:
        values, g, d = list(self.values), self.g.tolist(), self.d.tolist()
        keys = list(range(len(values)))  # list positions shift, so tuples have numbers of their own
        number = len(keys)
        info = {k: [v, int(x), int(y)] for k, v, x, y in zip(keys, values, g, d)}
        end = [None, int(g[-1]), int(d[-1])]
        order = values[:]  # sorted values beside `keys`
        heap: list = []
        version: dict[int, int] = {}

        def after(i: int):
            return info[keys[i + 1]] if i + 1 < len(keys) else end

        def cost(i: int) -> int:
            s = after(i)
            return info[keys[i]][1] + s[1] + s[2]

        def push(i: int) -> None:
            k = keys[i]
            version[k] = version.get(k, 0) + 1
            heapq.heappush(heap, (cost(i), k, version[k]))

        def find(k: int) -> int:
            i = bisect.bisect_left(order, info[k][0])
            while keys[i] != k:
                i += 1
            return i

        def drop(i: int) -> None:
            s = after(i)
            s[1] += info[keys[i]][1]
            version[keys[i]] = version.get(keys[i], 0) + 1
            del info[keys[i]], keys[i], order[i]
            if i < len(keys):
                push(i)
            if i:
                push(i - 1)

        for i in range(len(keys)):
            push(i)
        for x in items:
            i = bisect.bisect_right(order, x)
            s = info[keys[i]] if i < len(keys) else end
            info[number] = [x, 1, s[1] + s[2] - 1]
            keys.insert(i, number)
            order.insert(i, x)
            number += 1
            self.n += 1
            cap = self.cap
            push(i)
            if i:
                push(i - 1)
            if cost(i) <= cap:
                drop(i)
            else:
                while heap and (heap[0][1] not in info or version[heap[0][1]] != heap[0][2]):
                    heapq.heappop(heap)
                if heap and heap[0][0] <= cap:
                    drop(find(heapq.heappop(heap)[1]))
            self.peak_words = max(self.peak_words, 3 * (len(keys) + 1) + 2 * len(keys))
        self.values = np.array(order, self.values.dtype if len(self.values) else None) if order else self.values
        self.g = np.array([info[k][1] for k in keys] + [end[1]], np.int64)
        self.d = np.array([info[k][2] for k in keys] + [end[2]], np.int64)


class TheoryBand(Band):
    """New tuples get the full uncertainty; a prune every 1 / (2 eps) insertions merges whole bands."""

    def insert_all(self, items) -> None:
        period = max(1, int(1 / (2 * self.eps)))
        values, g, d = list(self.values), self.g[:-1].tolist(), self.d[:-1].tolist()
        for x in items:
            i = bisect.bisect_right(values, x)
            full = self.cap - 1 if 0 < i < len(values) else 0
            values.insert(i, x)
            g.insert(i, 1)
            d.insert(i, max(0, full))
            self.n += 1
            self.peak_words = max(self.peak_words, 3 * (len(values) + 1))
            if self.n % period == 0:
                values, g, d = self._prune(values, g, d)
        self.values = np.array(values, self.values.dtype if len(self.values) else None) if values else self.values
        self.g = np.array(g + [1], np.int64)
        self.d = np.array(d + [0], np.int64)

    def _prune(self, values: list, g: list, d: list) -> tuple[list, list, list]:
        cap = self.cap
        band = [self._band(x, cap) for x in d]
        keep_v, keep_g, keep_d, keep_b = [values[-1]], [g[-1]], [d[-1]], [band[-1]]
        i = len(values) - 2
        while i >= 1:
            # A tuple leaves together with those of lower bands before it, its descendants.
            first, total = i, g[i]
            while first - 1 >= 1 and band[first - 1] < band[i]:
                first -= 1
                total += g[first]
            if band[i] <= keep_b[-1] and total + keep_g[-1] + keep_d[-1] < cap:
                keep_g[-1] += total
                i = first - 1
            else:
                keep_v.append(values[i])
                keep_g.append(g[i])
                keep_d.append(d[i])
                keep_b.append(band[i])
                i -= 1
        if len(values) > 1:
            keep_v.append(values[0])
            keep_g.append(g[0])
            keep_d.append(d[0])
        return keep_v[::-1], keep_g[::-1], keep_d[::-1]

    @staticmethod
    def _band(x: int, cap: int) -> int:
        """0 for the newest tuples (d = cap), more for those that came while the capacity was smaller."""
        if x >= cap:
            return 0
        if x == 0:
            return cap.bit_length() + 1
        age = cap - x
        alpha = age.bit_length()
        low = (1 << alpha) + (cap % (1 << alpha))
        return alpha if age < low else alpha + 1


VARIANTS = {"batch": Band, "heap": HeapBand, "theory": TheoryBand}


def summarize(values: np.ndarray, eps: float, variant: str = "batch", buffer: int | None = None) -> Band:
    """One stream in the given order; the buffer of `batch` is of the summary's own order of size."""
    out = VARIANTS[variant](eps, values=np.empty(0, values.dtype))
    if variant == "batch":
        size = buffer or max(1024, int(2 / eps))
        for a in range(0, len(values), size):
            out.insert_batch(values[a : a + size])
    else:
        out.insert_all(values.tolist())
    return out


def merge(parts: list[Band], eps: float) -> Band:
    """A summary of all parts together, pruned once to `eps`."""
    parts = [p for p in parts if p.n]
    if not parts:
        return Band(eps)
    level = parts
    while len(level) > 1:  # neighbours first, so that each tuple moves once for each doubling
        level = [_merge_two(*level[k : k + 2]) if k + 1 < len(level) else level[k] for k in range(0, len(level), 2)]
    out = level[0]
    out = Band(eps, out.n, out.values, out.g, out.d, max(p.peak_words for p in parts))
    out.note()
    out.prune()
    return out


def _merge_two(a: Band, b: Band) -> Band:
    """Each value gains the rank bounds that its neighbours in the other list imply."""
    def seen(own: Band, other: Band, side: str) -> tuple[np.ndarray, np.ndarray]:
        low, high = own.ranks()
        other_low, other_high = other.ranks()
        i = np.searchsorted(other.values, own.values, side)
        below = np.where(i > 0, other_low[np.maximum(i - 1, 0)] + 1, 0)
        above = np.where(i < len(other.values), other_high[np.minimum(i, len(other.values) - 1)], other.n)
        return low + below, high + above

    lows, highs = zip(seen(a, b, "left"), seen(b, a, "right"))
    low, high = np.concatenate(lows), np.concatenate(highs)
    values = np.concatenate((a.values, b.values))
    order = np.argsort(values, kind="stable")
    values = values[order]
    low, high = np.maximum.accumulate(low[order]), np.minimum.accumulate(high[order][::-1])[::-1]
    g = np.diff(low, prepend=-1)
    n = a.n + b.n
    return Band(max(a.eps, b.eps), n, values, np.append(g, n + 1 - g.sum()), np.append(np.maximum(high - low, 0), 0), max(a.peak_words, b.peak_words))


# ---------------------------------------------------------------- on Spark

def _schema(kind: T.DataType, by: list[T.StructField]) -> T.StructType:
    tuples = T.ArrayType(T.StructType([T.StructField("v", kind), T.StructField("g", T.LongType()), T.StructField("d", T.LongType())]))
    return T.StructType([*by, T.StructField("algo", T.StringType()), T.StructField("eps", T.DoubleType()), T.StructField("n", T.LongType()), T.StructField("peak_words", T.LongType()), T.StructField("sentinel", T.LongType()), T.StructField("tuples", tuples)])


def _row(state: Band, algo: str) -> dict:
    return {"algo": algo, "eps": float(state.eps), "n": state.n, "peak_words": state.peak_words, "sentinel": int(state.g[-1]), "tuples": [(v.item() if isinstance(v, np.generic) else v, int(g), int(d)) for v, g, d in zip(state.values, state.g, state.d)]}


def _state(row) -> Band:
    tuples = [t if isinstance(t, tuple) else (t["v"], t["g"], t["d"]) for t in row["tuples"]]
    if not tuples:
        return Band(row["eps"])
    first = tuples[0][0]
    kind = np.int64 if isinstance(first, (int, np.integer)) else np.float64 if isinstance(first, (float, np.floating)) else object
    values = np.empty(len(tuples), kind)
    values[:] = [t[0] for t in tuples]
    return Band(row["eps"], int(row["n"]), values, np.array([t[1] for t in tuples] + [row["sentinel"]], np.int64), np.array([t[2] for t in tuples] + [0], np.int64), int(row["peak_words"]))


def _plain(series: pd.Series) -> np.ndarray:
    if series.dtype.kind in "iuf":
        return series.to_numpy()
    out = np.empty(len(series), object)
    out[:] = series.tolist()
    return out


def build(df: DataFrame, column: str, eps: float, variant: str = "batch", by: list[str] | None = None, order_by: list[str] | None = None, fan_in: int = 256, held: int = 400_000) -> DataFrame:
    """A summary of the column, or one for each group: partial summaries, then two levels of merges.

    A partition summarises the rows of each group where they are; what is shuffled are summaries,
    also of a group that has most rows. First `fan_in` neighbouring partitions' summaries of a
    group meet, then those of the group; a third of the error goes to each level. A partition
    that holds more than `held` tuples of many groups sends them and starts anew. `order_by`
    reads one stream in that order in one task, as the experiments on single streams do.
    """
    kind = df.schema[column].dataType
    if kind.typeName() in ("map", "boolean", "variant", "array") :
        raise TypeError(f"rank-band summaries of a {kind.typeName()} column are not defined")
    keys = [df.schema[c] for c in by or []]
    rows = df.select(*(by or []), F.col(column).alias("value"), *(order_by or [])).where(F.col("value").isNotNull())
    if kind.typeName() in ("float", "double"):
        rows = rows.where(~F.isnan("value")).withColumn("value", F.when(F.col("value") == 0, F.lit(0.0).cast(kind)).otherwise(F.col("value")))
    schema = _schema(kind, keys)
    names = [k.name for k in keys]
    leaf = eps / 3

    def frame(states: list[tuple[tuple, Band]]) -> pd.DataFrame:
        return pd.DataFrame([dict(zip(names, k)) | _row(s, f"band_{variant}") for k, s in states], columns=schema.fieldNames())

    if order_by:
        def stream(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            values = [_plain(f["value"]) for f in frames]
            yield frame([((), summarize(np.concatenate(values), eps, variant))] if values else [])

        return rows.repartition(1).sortWithinPartitions(*order_by).mapInPandas(stream, schema)
    inner = T.StructType([T.StructField("part", T.IntegerType()), *schema.fields])

    def leaves(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        states: dict[tuple, Band] = {}
        number = size = 0
        for f in frames:
            if not len(f):
                continue
            number = int(f["pid"].iloc[0])
            for key, own in grouped(f, names):
                values = _plain(own["value"])
                state = states.get(key)
                if state is None:
                    state = states[key] = VARIANTS[variant](leaf, values=np.empty(0, values.dtype))
                size -= len(state.values)
                state.insert_batch(values) if variant == "batch" else state.insert_all(values.tolist())
                size += len(state.values)
            if size > held:
                yield frame(list(states.items())).assign(part=number // fan_in)[inner.fieldNames()]
                states, size = {}, 0
        if states:
            yield frame(list(states.items())).assign(part=number // fan_in)[inner.fieldNames()]

    def combine(error: float):
        def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
            return frame([(key[: len(names)], merge([_state(r) for r in rows.to_dict("records")], error))]).assign(part=0)[inner.fieldNames()]

        return run

    partial = rows.withColumn("pid", F.spark_partition_id()).mapInPandas(leaves, inner)
    some = partial.groupBy(*names, "part").applyInPandas(combine(2 * eps / 3), inner)
    return some.groupBy(*names).applyInPandas(combine(eps), inner).drop("part")


def grouped(frame: pd.DataFrame, names: list[str]) -> Iterator[tuple[tuple, pd.DataFrame]]:
    """(key, rows) of each group of a batch; a null is a key of its own."""
    if not names:
        yield (), frame
        return
    for key, own in frame.groupby(names, sort=False, dropna=False):
        yield tuple(None if pd.isna(k) else k for k in key), own


def collect(summary: DataFrame) -> Band:
    row = summary.first()
    return _state(row.asDict()) if row else Band(0.5)


def query(summary: DataFrame, phis, rule: str = "midpoint") -> DataFrame:
    """(by..., phi, value) from summaries, with array functions only.

    `midpoint` minimises the far end of the rank interval; ties go to the first tuple.
    """
    by = [c for c in summary.columns if c not in ("algo", "eps", "n", "peak_words", "sentinel", "tuples")]
    exploded = summary.select(*by, "n", "eps", F.posexplode("tuples").alias("_i", "_t"))
    w = Window.partitionBy(*(by or [F.lit(0)])).orderBy("_i")  # a summary's tuples, not the data
    bounds = exploded.select(*by, "n", "_i", F.col("_t.v").alias("_v"), (F.sum("_t.g").over(w) - 1).alias("_low"), F.col("_t.g").alias("_g"), F.col("_t.d").alias("_d")).withColumn("_high", F.col("_low") + F.col("_d"))
    joined = bounds.crossJoin(F.broadcast(phi_frame(summary.sparkSession, fractions(phis))))
    if rule == "printed":
        widest = F.max(F.col("_g") + F.col("_d")).over(Window.partitionBy(*(by or [F.lit(0)]), "phi"))
        rank = F.ceil(F.col("phi") * F.col("n"))
        ok = joined.withColumn("ok", F.col("_high") + 1 <= 1 + rank + widest / 2)
        # The tuple before the first that fails: the largest i with no failure up to it.
        first_bad = ok.groupBy(*by, "phi").agg(F.min(F.when(~F.col("ok"), F.col("_i"))).alias("bad"), F.max("_i").alias("last"))
        take = first_bad.select(*by, "phi", F.greatest(F.coalesce(F.col("bad") - 1, F.col("last")), F.lit(0)).alias("_i"))
        return bounds.join(take, [*by, "_i"]).select(*by, "phi", F.col("_v").alias("value"))
    target = F.col("phi").cast("double") * F.col("n")
    far = F.greatest(F.abs(F.col("_low") - target), F.abs(F.col("_high") - target))
    return joined.groupBy(*by, "phi").agg(F.min_by("_v", F.struct(far, "_i")).alias("value"))
