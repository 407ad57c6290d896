"""Structured Streaming forms: windowed counters, sessions, stateful summaries, continuous answers.

Event times without a zone become timestamps in the session's zone first, because a watermark
needs that type.
"""

from __future__ import annotations

from datetime import datetime, timedelta

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

from ..dyadic import hashing
from ..dyadic.sketch import Sketch, _coefficients


def timed(df: DataFrame, ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    df = df.withColumn(ts, F.col(ts).cast("timestamp"))
    return df.withWatermark(ts, delay) if df.isStreaming else df


def windowed(df: DataFrame, ts: str, size: str, slide: str | None = None, delay: str = "1 hour"):
    """Grouped rows of tumbling or sliding windows."""
    return timed(df, ts, delay).groupBy(F.window(ts, size, slide) if slide else F.window(ts, size))


def sessions(df: DataFrame, gap: str = "30 minutes", ts: str = "ts", user: str = "user_id", value: str = "value") -> DataFrame:
    """(user, start, end, n, total) of activity without a pause of `gap`."""
    grouped = timed(df, ts, gap).groupBy(user, F.session_window(ts, gap).alias("w"))
    return grouped.agg(F.count("*").alias("n"), F.sum(value).alias("total")).select(user, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "total")


def counters(df: DataFrame, sketch: Sketch, item: str = "item", delta: str | None = None, ts: str | None = None, size: str = "1 day") -> DataFrame:
    """Sketch counters of a stream by plain aggregation; with `ts` those of each window.

    The exact levels come as row -1. The state is the counters, whatever the stream's length.
    """
    spark = df.sparkSession
    c = F.col(delta).cast("long") if delta else F.lit(1).cast("long")
    keys = []
    if ts:
        df = timed(df, ts).withColumn("window", F.window(ts, size))
        keys = ["window"]
    base = df.where(F.col(item).isNotNull()).select(*keys, F.col(item).cast("long").alias("item"), c.alias("c"))
    exact = spark.range(sketch.lowest_exact, sketch.log_u + 1).select(F.col("id").cast("int").alias("level"), F.lit(-1).alias("row"), *(F.lit(0).cast("long").alias(k) for k in ("a", "b", "c3", "c2", "c1", "c0")))
    rows = base.withColumnRenamed("c", "delta").join(F.broadcast(_coefficients(spark, sketch).unionByName(exact)))
    rows = rows.withColumn("node", F.expr("shiftright(item, level)"))
    bucket = F.when(F.col("row") < 0, F.col("node")).otherwise(F.expr(hashing.spark_sql(hashing.bucket_sql("node", str(sketch.w)))).cast("long"))
    sign = F.expr(hashing.spark_sql(hashing.sign_sql("node"))) if sketch.kind == "signed" else F.lit(1)
    amount = F.when(F.col("row") < 0, F.col("delta")).otherwise(F.col("delta") * sign)
    return rows.select(*keys, "level", "row", bucket.alias("bucket"), amount.alias("amount")).groupBy(*keys, "level", "row", "bucket").agg(F.sum("amount").cast("long").alias("c"))


def grown(parts: list, state, eps: float) -> list:
    """Parts (summary, level) with one more; equal levels merge, each within a larger share of eps.

    A stream of k batches has at most log2(k) + 1 parts, and each is pruned for its own rows, so
    the state grows with the logarithm of the stream. Errors of disjoint parts add up to eps.
    """
    from ..summaries import band

    parts = [*parts, (state, 0)]
    while len(parts) > 1 and parts[-1][1] == parts[-2][1]:
        (a, level), (b, _) = parts.pop(), parts.pop()
        parts.append((band.merge([b, a], eps * (1 - 1 / (level + 3))), level + 1))
    return parts


class RunningSummary:
    """A mergeable summary behind `foreachBatch`: each batch is summarised and merged once.

    With a `folder` the state is a table with a row for each part, keyed by the batch number:
    a restarted stream goes on from the batch that its checkpoint has. Batches that come again
    after a failure are recognised by their number.
    """

    def __init__(self, column: str, eps: float, phis, folder: str | None = None):
        self.column, self.eps, self.phis, self.folder = column, eps, phis, folder
        self.parts: list = []
        self.last: int | None = None
        self.answers: list[tuple[int, int, list]] = []  # batch, rows so far, answers since the start

    def _load(self, spark, before: int) -> None:
        from pyspark.errors import AnalysisException

        from ..summaries import band

        try:
            stored = spark.read.parquet(self.folder)
        except AnalysisException:  # no batch yet
            return
        newest = stored.where(F.col("batch") <= before).agg(F.max("batch")).first()[0]
        if newest is not None:
            rows = stored.where(F.col("batch") == newest).orderBy("place").collect()
            self.parts, self.last = [(band._state(r.asDict()), r["part_level"]) for r in rows], newest

    def __call__(self, batch: DataFrame, number: int) -> None:
        from ..summaries import band

        if self.last is None and self.folder:
            self._load(batch.sparkSession, number)
        if self.last is not None and number <= self.last:
            return
        made = band.build(batch, self.column, self.eps / 2)
        row = made.first()
        self.parts = grown(self.parts, band._state(row.asDict()) if row else band.Band(self.eps / 2), self.eps)
        if self.folder:
            schema = StructType([*made.schema.fields, StructField("place", IntegerType()), StructField("part_level", IntegerType())])
            rows = [band._row(s, "band_batch") | {"place": k, "part_level": level} for k, (s, level) in enumerate(self.parts)]
            batch.sparkSession.createDataFrame([tuple(r[c] for c in schema.fieldNames()) for r in rows], schema).coalesce(1).write.mode("overwrite").parquet(f"{self.folder}/batch={number}")
        self.last = number
        now = self.summary()
        self.answers.append((number, now.n, now.query(self.phis)))

    def summary(self):
        from ..summaries import band

        return band.merge([p for p, _ in self.parts], self.eps)


def stateful_quantiles(df: DataFrame, column: str, eps: float, phis, by: list[str] | None = None) -> DataFrame:
    """(by..., n, phi, value) of a stream so far, after each trigger, from summaries in Spark's own state.

    Partitions summarise the rows of a batch where they are; the state of a group takes in their
    summaries only. It lies in the state store beside the query's checkpoint, so a restarted
    query goes on with it. Output mode is update; numeric columns only.
    """
    import pickle

    import numpy as np
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    from ..domain import fractions
    from ..summaries import band

    names, grid = by or [], fractions(phis)
    keys = ", ".join(f"`{df.schema[c].name}` {df.schema[c].dataType.simpleString()}" for c in names)
    lead = f"{keys}, " if keys else ""
    rows = df.select(*names, F.col(column).cast("double").alias("value")).where("value is not null and not isnan(value)")

    def leaves(frames):
        states: dict[tuple, band.Band] = {}
        for f in frames:
            for key, own in band.grouped(f, names) if len(f) else ():
                states.setdefault(key, band.Band(eps / 3, values=np.empty(0, np.float64))).insert_batch(own["value"].to_numpy())
        if states:
            yield pd.DataFrame([(*key, pickle.dumps(s)) for key, s in states.items()], columns=[*names, "packed"])

    def update(key: tuple, frames, state):
        parts, n = (pickle.loads(state.get[0]), state.get[1]) if state.exists else ([], 0)
        came = [pickle.loads(x) for f in frames for x in f["packed"]]
        if came:
            one = band.merge(came, eps / 2)
            parts, n = grown(parts, one, eps), n + one.n
            state.update((pickle.dumps(parts), n))
        found = band.merge([p for p, _ in parts], eps).query(grid)
        yield pd.DataFrame([(*key[: len(names)], n, p, float(v)) for p, v in zip(grid, found)], columns=[*names, "n", "phi", "value"])

    partial = rows.mapInPandas(leaves, f"{lead}packed binary")
    grouped = partial.groupBy(*names) if names else partial.withColumn("all_rows", F.lit(0)).groupBy("all_rows")
    return grouped.applyInPandasWithState(update, f"{lead}n long, phi decimal(18,9), value double", "packed binary, n long", "update", GroupStateTimeout.NoTimeout)


class SlidingSummary:
    """Quantiles of sliding windows behind `foreachBatch`, from mergeable summaries of their panes.

    A pane is as long as the slide, a window is `panes` of them; each row is summarised once, in
    its pane, and a window merges its panes. Equal levels of a pane's parts merge, each level
    within a larger share of eps, so a pane's state grows with the logarithm of its batches.
    With `delay` a pane ends once the latest time seen is past its last window by that much:
    answers of closed windows stay, later rows of ended panes are left out.
    """

    def __init__(self, column: str, eps: float, phis, ts: str = "ts", slide: timedelta = timedelta(days=1), panes: int = 2, delay: timedelta | None = None):
        self.column, self.eps, self.phis, self.ts, self.slide, self.count, self.delay = column, eps, phis, ts, slide, panes, delay
        self.panes: dict[int, list] = {}  # pane: [(summary, level)]
        self.closed: dict[int, tuple[int, list]] = {}  # first pane of a window: rows, answers
        self.seen: set[int] = set()
        self.latest: int | None = None
        self.limit: int | None = None  # windows that end at or before this pane are closed

    def pane(self):
        """The number of a row's pane; times count from 1970 in their own zone."""
        step = self.slide // timedelta(microseconds=1)
        us = f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast({self.ts} as timestamp_ntz))"
        return F.expr(f"({us} - pmod({us}, {step}L)) div {step}L"), F.expr(us)

    def __call__(self, batch: DataFrame, number: int) -> None:
        from ..summaries import band

        if number in self.seen:
            return
        self.seen.add(number)
        pane, us = self.pane()
        rows = batch.select(pane.alias("pane"), us.alias("us"), F.col(self.column).alias("value")).where("pane is not null")
        if self.limit is not None:
            rows = rows.where(F.col("pane") + self.count > self.limit)
        for r in band.build(rows, "value", self.eps / 2, by=["pane"]).collect():  # summaries, one for each pane of the batch
            self.panes[r["pane"]] = grown(self.panes.get(r["pane"], []), band._state(r.asDict()), self.eps)
        if self.delay is not None and (last := rows.agg(F.max("us")).first()[0]) is not None:
            self.latest = last if self.latest is None else max(last, self.latest)
            self._close((self.latest - self.delay // timedelta(microseconds=1)) // (self.slide // timedelta(microseconds=1)))

    def _close(self, limit: int) -> None:
        if self.limit is None or limit > self.limit:
            for first in [w for w in self._open() if w + self.count <= limit]:
                self.closed[first] = self._answer(first)
            self.limit = limit
            self.panes = {k: v for k, v in self.panes.items() if k + self.count > limit}

    def _open(self) -> list[int]:
        return sorted({p - k for p in self.panes for k in range(self.count)} - self.closed.keys())

    def _answer(self, first: int) -> tuple[int, list]:
        from ..summaries import band

        state = band.merge([s for k in range(self.count) for s, _ in self.panes.get(first + k, [])], self.eps)
        return state.n, state.query(self.phis)

    def answers(self) -> list[tuple[datetime, int, list]]:
        """(start, rows, answers) of every window so far; windows without a value don't occur."""
        found = self.closed | {w: self._answer(w) for w in self._open()}
        return [(datetime(1970, 1, 1) + w * self.slide, *found[w]) for w in sorted(found)]


class RunningDigest:
    """A tree digest behind `foreachBatch`; it is compressed when the stream has doubled, not at each batch."""

    def __init__(self, item: str, log_u: int, eps: float):
        self.item, self.log_u, self.eps = item, log_u, eps
        self.nodes: dict[tuple[int, int], int] = {}
        self.n = self.last = self.compressions = 0
        self.seen: set[int] = set()

    def __call__(self, batch: DataFrame, number: int) -> None:
        from ..summaries import digest

        if number in self.seen:
            return
        self.seen.add(number)
        for level, node, c in digest.build(batch, self.item, self.log_u, self.eps / 2).collect():  # a digest's nodes
            self.nodes[(level, node)] = self.nodes.get((level, node), 0) + c
            self.n += c
        if self.n >= 2 * self.last:
            self.compress()

    def compress(self) -> None:
        import numpy as np

        from ..summaries import digest

        self.last, self.compressions = self.n, self.compressions + 1
        if self.nodes:
            keys = np.array(list(self.nodes), np.int64)
            level, node, c = digest.fold(keys[:, 0], keys[:, 1], np.array(list(self.nodes.values()), np.int64), self.log_u, self.n // (2 * digest.factor(self.log_u, self.eps)))
            self.nodes = {(int(l), int(v)): int(x) for l, v, x in zip(level, node, c) if x}

    def digest(self, spark) -> DataFrame:
        from ..summaries.digest import NODES

        return spark.createDataFrame([(l, v, c) for (l, v), c in self.nodes.items()], NODES)


def late_policy(df: DataFrame, ts: str, delay: str, key: str) -> DataFrame:
    """Drops repeats of a key inside the watermark; rows behind it are dropped by the engine."""
    marked = timed(df, ts, delay)
    return marked.dropDuplicatesWithinWatermark([key]) if df.isStreaming else marked.dropDuplicates([key])


class LateRows:
    """Splits batches behind `foreachBatch`: rows in time go to `use`, later ones to a side table.

    A late deletion must not be lost silently, or the counters keep what it should cancel: the
    side table has it, with the number of its batch, for a later correction.
    """

    def __init__(self, use, folder: str, ts: str = "ts", delay: timedelta = timedelta(hours=1)):
        self.use, self.folder, self.ts, self.delay = use, folder, ts, delay
        self.latest: datetime | None = None

    def __call__(self, batch: DataFrame, number: int) -> None:
        in_time = F.lit(True) if self.latest is None else F.col(self.ts) >= F.lit(self.latest - self.delay)
        batch.where(~in_time).write.mode("overwrite").parquet(f"{self.folder}/batch={number}")
        self.use(batch.where(in_time), number)
        newest = batch.agg(F.max(self.ts)).first()[0]
        if newest is not None:
            self.latest = newest if self.latest is None else max(newest, self.latest)
