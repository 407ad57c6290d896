"""Exact quantiles, ranks and selection: the ground truth of every measure.

The phi-quantile is the element at 0-based position floor(phi * n) of the sorted column; nulls
are left out. Nothing here sorts a whole column in one task: rounds of counting narrow each
wanted position to an interval between two sampled values, until the intervals hold so few rows
that they can be sorted. Each round divides an interval by the number of ranges, so their number
is the logarithm of the rows; a value that holds many rows becomes a bound and is done at once.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from decimal import Decimal
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .domain import fractions, phi_frame
from .plans.store import written


def _refuse(df: DataFrame, column: str) -> None:
    kind = df.schema[column].dataType.typeName()
    if kind in ("map", "boolean", "variant"):
        raise TypeError(f"quantiles of a {kind} column are not defined")


def _bounds(df: DataFrame, column: str, parts: int) -> list:
    """At most parts - 1 cut values, from the rows with the smallest hashes; equal cuts merge."""
    if parts < 2:
        return []
    sample = df.select(column).where(F.col(column).isNotNull()).withColumn("h", F.xxhash64(column, F.spark_partition_id(), F.monotonically_increasing_id())).orderBy("h").limit(64 * parts).select(column)
    values = sorted(r[0] for r in sample.collect())
    cuts = [values[len(values) * k // parts] for k in range(1, parts)] if values else []
    return sorted(set(cuts))


def locate(column: Column, cuts: list) -> Column:
    """How many of the ascending cuts are at most the value.

    Few cuts are a balanced tree of comparisons; a tree of many would outgrow what the JVM
    compiles, so those are searched in a literal array, step by halved step.
    """
    def tree(a: int, b: int) -> Column:
        if a == b:
            return F.lit(a)
        m = (a + b) // 2
        return F.when(column < F.lit(cuts[m]), tree(a, m)).otherwise(tree(m + 1, b))

    if len(cuts) < 64:
        return tree(0, len(cuts))
    # The column stays outside the lambdas: Spark's optimizer numbers their variables from 0 when it compares
    # expressions, and loses a column inside a lambda that has one of those numbers (the first table of a session).
    steps = F.array(*(F.lit(1 << k) for k in range(len(cuts).bit_length() - 1, -1, -1)))
    search = lambda v: F.aggregate(steps, F.lit(0), lambda at, step: F.when(v >= F.get(F.lit(cuts), at + step - 1), at + step).otherwise(at))
    return F.get(F.transform(F.array(column), search), F.lit(0))


#: Rows that an interval may hold when it is sorted, and rows of a range of the grouped form.
DIRECT = 50_000
RANGE_ROWS = 250_000


def _apart(spans: dict) -> dict:
    """Overlapping intervals {phi: (low, high, upto)} become one, so that those left are disjoint."""
    out: dict = {}
    order = sorted(spans.items(), key=lambda x: (x[1][0] is not None, x[1][0] if x[1][0] is not None else 0))
    group: list = []

    def close() -> None:
        highs = [s[1] for _, s in group]
        whole = (group[0][1][0], None if None in highs else max(highs), group[0][1][2])
        out.update(dict.fromkeys((p for p, _ in group), whole))

    for p, span in order:
        if group:
            highs = [s[1] for _, s in group]
            if None not in highs and span[0] is not None and span[0] >= max(highs):
                close()
                group = []
        group.append((p, span))
    if group:
        close()
    return out


def _regions(rows: DataFrame, bounds: list, spans) -> DataFrame:
    """Rows strictly inside one of the disjoint intervals, with `region`, the number of bounds at most the value, and `same`, whether one equals it."""
    literal = F.lit(bounds) if bounds else None
    marked = rows.withColumn("region", locate(F.col("value"), bounds))
    same = F.coalesce(F.get(literal, F.col("region") - 1) == F.col("value"), F.lit(False)) if bounds else F.lit(False)
    marked = marked.withColumn("same", same)
    if any(low is not None or high is not None for low, high, _ in spans):
        open_regions, open_bounds = set(), set()
        for low, high, _ in spans:
            first = 0 if low is None else bisect_right(bounds, low)
            last = len(bounds) if high is None else bisect_left(bounds, high)
            open_regions.update(range(first, last + 1))
            open_bounds.update(range(first + 1, last + 1))  # regions whose lower bound lies inside as well
        allowed = F.lit([k in open_regions for k in range(len(bounds) + 1)]), F.lit([k in open_bounds for k in range(len(bounds) + 1)])
        marked = marked.where(F.when(F.col("same"), F.get(allowed[1], F.col("region"))).otherwise(F.get(allowed[0], F.col("region"))))
    return marked


def _ends(spans) -> set:
    return {x for low, high, _ in spans for x in (low, high) if x is not None}


def select_positions(rows: DataFrame, positions: dict, size: int | None = None, ranges: int = 32, direct: int = DIRECT, rounds: int | None = None, start: dict | None = None, held: dict | None = None) -> DataFrame:
    """(phi, value): the values at several sorted positions {phi: position} of rows (value, w).

    A row stands for w equal elements; `size` is the number of rows, if known. A round has two
    scans for all positions together: a sample for the cuts of the open intervals and one partial
    aggregation to two numbers for each range. `start` gives known intervals {phi: (low, high,
    elements up to low)}, both ends left out, and `held` the rows in them, where known; with `rounds` the last one sorts whatever is left.
    What meets at the driver are cuts and counts.
    """
    spark, kind = rows.sparkSession, rows.schema["value"].dataType
    found: list[tuple] = []
    spans = _apart({p: (start or {}).get(p, (None, None, 0)) for p in positions})
    held = dict(held or {}) if size is None else {(None, None, 0): size}
    done = 0
    while wide := {s for s in spans.values() if held.get(s, direct + 1) > direct}:
        if rounds is not None and done >= rounds:
            break
        done += 1
        bounds = sorted(_ends(wide))
        inside = _regions(rows, bounds, wide).select("value", "w")
        sample = inside.select("value", F.xxhash64("value", F.spark_partition_id(), F.monotonically_increasing_id()).alias("h")).orderBy("h").limit(32 * ranges * len(wide))
        sample = sorted(r["value"] for r in sample.collect())
        for low, high, _ in wide:
            own = sample[0 if low is None else bisect_right(sample, low) : len(sample) if high is None else bisect_left(sample, high)]
            bounds += [own[len(own) * k // ranges] for k in range(1, ranges)] if len(own) > ranges else own
        bounds = sorted(set(bounds))
        sums = {(r["region"], r["same"]): (r["w"], r["n"]) for r in _regions(inside, bounds, ()).groupBy("region", "same").agg(F.sum("w").alias("w"), F.count("*").alias("n")).collect()}
        for span in wide:
            low, high, upto = span
            own = {p: positions[p] for p, s in spans.items() if s == span}
            for k in range(0 if low is None else bisect_right(bounds, low), (len(bounds) if high is None else bisect_left(bounds, high)) + 1):
                for equal in (True, False):
                    w, n = sums.get((k, equal), (0, 0))
                    for p, position in own.items():
                        if upto <= position < upto + w:
                            if equal:
                                found.append((p, bounds[k - 1]))
                                del spans[p]
                            else:
                                spans[p] = (bounds[k - 1] if k else None, bounds[k] if k < len(bounds) else None, upto)
                                held[spans[p]] = n
                    upto += w
    out = spark.createDataFrame(found, f"phi decimal(18,9), value {kind.simpleString()}")
    if spans:
        # The intervals are disjoint: each is sorted by a task of its own.
        bounds = sorted(_ends(spans.values()))
        wanted = [(p, 0 if s[0] is None else bisect_right(bounds, s[0]), positions[p] - s[2]) for p, s in spans.items()]
        counts = _regions(rows, bounds, set(spans.values())).groupBy("region", "value").agg(F.sum("w").alias("w"))
        upto = counts.withColumn("upto", F.sum("w").over(Window.partitionBy("region").orderBy("value")))
        hit = (F.col("position") < F.col("upto")) & (F.col("position") >= F.col("upto") - F.col("w"))
        out = out.unionByName(upto.join(F.broadcast(spark.createDataFrame(wanted, "phi decimal(18,9), region int, position long")), "region").where(hit).select("phi", "value"))
    return out


def _rows(df: DataFrame, column: str, weight: str | None = None) -> DataFrame:
    return df.where(F.col(column).isNotNull()).select(F.col(column).alias("value"), (F.col(weight) if weight else F.lit(1)).cast("long").alias("w"))


def _positions(rows: DataFrame, phis) -> tuple[dict, int]:
    """(positions of the fractions, number of rows)."""
    got = rows.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("n"), F.count("*").alias("rows")).first()
    return ({p: int(p * got["n"]) for p in fractions(phis)} if got["n"] else {}), got["rows"]


def by_sort(df: DataFrame, column: str, phis, by: list[str] | None = None) -> DataFrame:
    """(by..., phi, value) by sorting; without groups only intervals around wanted positions are sorted.

    With groups the distinct values of each are sorted, in ranges, so that no group is one task.
    """
    _refuse(df, column)
    if by:
        return by_counts(df, column, phis, by)
    rows = _rows(df, column)
    positions, size = _positions(rows, phis)
    return select_positions(rows, positions, size)


def by_counts(df: DataFrame, column: str, phis, by: list[str] | None = None, weight: str | None = None) -> DataFrame:
    """(by..., phi, value) from counts of distinct values, which are computed once.

    With groups: prefix sums inside ranges and over range totals, with as many ranges as the
    number of counts asks for. `weight` sums a column instead of counting rows.
    """
    _refuse(df, column)
    by = by or []
    counted = df.where(F.col(column).isNotNull()).groupBy(*by, F.col(column).alias("value")).agg((F.sum(weight) if weight else F.count("*")).cast("long").alias("w")).where("w > 0")
    counted = written(counted, "counts")
    if not by:
        positions, size = _positions(counted, phis)
        return select_positions(counted, positions, size)
    parts = min(4096, counted.count() // RANGE_ROWS + 1)
    dealt = counted.withColumn("range", locate(F.col("value"), _bounds(counted, "value", parts)))
    totals = dealt.groupBy(*by, "range").agg(F.sum("w").alias("t"))
    all_ranges = Window.partitionBy(*by)  # at most `parts` rows of each group
    totals = totals.select(*by, "range", "t", (F.sum("t").over(all_ranges.orderBy("range")) - F.col("t")).alias("before"), F.sum("t").over(all_ranges).alias("n"))
    position = F.floor(F.col("phi") * F.col("n")) - F.col("before")
    wanted = totals.join(F.broadcast(phi_frame(df.sparkSession, phis))).withColumn("position", position).where((F.col("position") >= 0) & (F.col("position") < F.col("t")))

    def same(x: str, y: str) -> Column:
        return reduce(Column.__and__, [F.col(f"{x}.{c}").eqNullSafe(F.col(f"{y}.{c}")) for c in [*by, "range"]])

    # Only ranges that hold a position are sorted.
    inside = dealt.alias("x").join(wanted.select(*by, "range").distinct().alias("y"), same("x", "y"), "left_semi")
    prefix = inside.withColumn("upto", F.sum("w").over(Window.partitionBy(*by, "range").orderBy("value")))
    hit = (F.col("y.position") < F.col("x.upto")) & (F.col("y.position") >= F.col("x.upto") - F.col("x.w"))
    return prefix.alias("x").join(wanted.alias("y"), same("x", "y") & hit).select(*(F.col(f"x.{c}").alias(c) for c in by), "y.phi", "x.value")


def rank(df: DataFrame, column: str, probes: list, weight: str | None = None) -> DataFrame:
    """(x, less, equal, n): how many values are smaller than, and equal to, each probe.

    One aggregation to two numbers for each gap between probes; those meet at the driver.
    """
    probes = sorted({p.item() if hasattr(p, "item") else p for p in probes})  # numpy scalars too
    rows = df.where(F.col(column).isNotNull()).select(F.col(column).alias("value"), (F.col(weight) if weight else F.lit(1)).cast("long").alias("w"))
    counted = rows.withColumn("gap", locate(F.col("value"), probes))
    same = F.array(*(F.lit(p) for p in probes)) if probes else None
    hit = F.coalesce(F.get(same, F.col("gap") - 1) == F.col("value"), F.lit(False)) if probes else F.lit(False)
    sums = {(r["gap"], r["hit"]): r["w"] for r in counted.groupBy("gap", hit.alias("hit")).agg(F.sum("w").alias("w")).collect()}
    out, less = [], 0
    n = sum(sums.values())
    for k, x in enumerate(probes):
        less += sums.get((k, False), 0) + sums.get((k, True), 0)
        out.append((x, less, sums.get((k + 1, True), 0), n))
    kind = df.schema[column].dataType.simpleString()
    return df.sparkSession.createDataFrame(out, f"x {kind}, less long, equal long, n long")


def select_kth(df: DataFrame, column: str, k: int, seed: int = 7, direct: int = 100_000) -> object:
    """The element at position k by repeated pivoting; each round one filtered count, no sort of the whole."""
    low = high = None
    rows = df.select(F.col(column).alias("value")).where(F.col("value").isNotNull())
    for step in range(200):
        inside = rows
        if low is not None:
            inside = inside.where(F.col("value") > F.lit(low))
        if high is not None:
            inside = inside.where(F.col("value") < F.lit(high))
        sample = inside.withColumn("h", F.xxhash64("value", F.lit(seed + step))).orderBy("h").limit(257).select("value").collect()
        if not sample:
            raise IndexError("position outside the column")
        pivot = sorted(r[0] for r in sample)[len(sample) // 2]
        got = inside.agg(F.count(F.when(F.col("value") < F.lit(pivot), 1)).alias("less"), F.count(F.when(F.col("value") == F.lit(pivot), 1)).alias("equal"), F.count("*").alias("n")).first()
        if k >= got["n"]:
            raise IndexError("position outside the column")
        if got["n"] <= direct and step:
            return select_positions(_rows(inside, "value"), {Decimal(0): k}, got["n"], direct=direct).first()["value"]
        if k < got["less"]:
            high = pivot
        elif k < got["less"] + got["equal"]:
            return pivot
        else:
            k, low = k - got["less"] - got["equal"], pivot
    raise RuntimeError("selection did not end")


def from_ranks(rows: DataFrame, positions: dict, ranks: list, rounds: int | None = None, direct: int = DIRECT) -> DataFrame:
    """(phi, value) at sorted positions, starting between values whose ranks (x, less, equal) are known."""
    known = sorted(ranks)
    found, start, held = [], {}, {}
    for p, position in positions.items():
        k = bisect_right([less for _, less, _ in known], position)
        low, less, equal = known[k - 1] if k else (None, 0, 0)
        if low is not None and position < less + equal:
            found.append((p, low))
            continue
        high, more = known[k][:2] if k < len(known) else (None, None)
        start[p] = (low, high, less + equal)
        if more is not None:
            held[start[p]] = more - less - equal
    out = rows.sparkSession.createDataFrame(found, f"phi decimal(18,9), value {rows.schema['value'].dataType.simpleString()}")
    return out.unionByName(select_positions(rows, {p: positions[p] for p in start}, direct=direct, rounds=rounds, start=start, held=held)) if start else out


def multipass(df: DataFrame, column: str, phis, passes: int = 2, eps: float = 0.01) -> DataFrame:
    """Exact quantiles in few passes: a summary brackets all positions, further ones narrow the brackets.

    The first pass builds one summary for all fractions and counts the ranks of the brackets'
    ends, passes between count ranges inside the brackets, the last sorts what is left of them.
    """
    from .summaries import band

    rows = _rows(df, column)
    state = band.collect(band.build(rows.select("value"), "value", eps))
    wanted = {p: int(p * state.n) for p in fractions(phis)} if state.n else {}
    plain = lambda v: v.item() if hasattr(v, "item") else v
    ends = {plain(v) for k in wanted.values() for v in state.bounds(k) if v is not None}
    ranks = [(r["x"], r["less"], r["equal"]) for r in rank(rows, "value", list(ends)).collect()] if ends else []
    return from_ranks(rows, wanted, ranks, rounds=max(0, passes - 2))


def remaining(updates: DataFrame, item: str = "item", delta: str = "delta") -> DataFrame:
    """(item, c) of a turnstile stream; a negative multiplicity is an error."""
    net = updates.groupBy(F.col(item).alias("item")).agg(F.sum(delta).cast("long").alias("c"))
    checked = F.when(F.col("c") < 0, F.raise_error(F.concat(F.lit("more deletions than insertions of "), F.col("item").cast("string"))).cast("long")).otherwise(F.col("c"))
    return net.select("item", checked.alias("c")).where("c > 0")


def small_universe(df: DataFrame, item: str, phis, delta: str | None = None) -> DataFrame:
    """Quantiles from one exact counter for each member of a small universe."""
    return by_counts(df, item, phis, weight=delta)
