from collections import defaultdict
from datetime import datetime, timedelta

import pytest

from rankengine import measure
from rankengine.domain import grid
from rankengine.dyadic import sketch as dyadic
from rankengine.sources import io
from rankengine.streaming import streams
from rankengine.summaries import band, digest

FOLDER = "/root/testdata/sf0.001"
SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


@pytest.fixture(scope="module")
def files(spark, tmp_path_factory):
    """The events in several files, so that a stream has several batches."""
    folder = tmp_path_factory.mktemp("events")
    df = io.table(spark, FOLDER, "events")
    for k in range(6):
        df.where(f"event_id % 6 = {k}").coalesce(1).write.parquet(str(folder / f"{k}"))
    return folder


def live(spark, files):
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(files))


def test_running_summary(spark, files):
    state = streams.RunningSummary("value", 0.1, ["0.5"])
    live(spark, files).select("value").writeStream.foreachBatch(state).trigger(availableNow=True).start().awaitTermination()
    events = io.table(spark, FOLDER, "events")
    assert len(state.answers) == 6 and state.answers[-1][1] == 1000
    state(events, state.answers[-1][0])  # a batch that comes again
    assert state.summary().n == 1000
    answers = spark.createDataFrame(list(zip(grid(0.1), map(float, state.summary().query(grid(0.1))))), "phi decimal(18,9), value double")
    assert measure.guarantee(measure.rank_error(events, "value", answers), 0.1).first()["ok"]


def test_running_summary_stays_small_and_survives_a_restart(spark, tmp_path):
    import numpy as np

    parts, sizes = [], []
    for k in range(256):
        values = np.random.default_rng(k).permutation(2000) + 0.5
        parts = streams.grown(parts, band.summarize(values, 0.05), 0.1)
        sizes.append(sum(len(s.values) for s, _ in parts))
    assert len(parts) <= 9 and all(n <= 40 * (k + 1).bit_length() for k, n in enumerate(sizes))  # logarithmic
    whole = band.merge([s for s, _ in parts], 0.1)
    assert whole.n == 512_000 and all(abs(v - float(p) * 2000) <= 0.1 * 2000 + 1 for p, v in zip(grid(0.1), whole.query(grid(0.1))))

    folder, df = str(tmp_path / "state"), spark.range(1000).selectExpr("cast(id as double) as value")
    first = streams.RunningSummary("value", 0.1, ["0.5"], folder)
    for k in range(5):
        first(df.where(f"value % 8 = {k}"), k)
    again = streams.RunningSummary("value", 0.1, ["0.5"], folder)  # a new driver
    again(df.where("value % 8 = 4"), 4)  # the batch that failed comes again
    for k in range(5, 8):
        again(df.where(f"value % 8 = {k}"), k)
    assert again.summary().n == 1000 and abs(again.answers[-1][2][0] - 500) <= 100


def test_state_in_spark_survives_a_restart(spark, files, tmp_path):
    checkpoint, events = str(tmp_path / "c"), io.table(spark, FOLDER, "events").collect()
    extra = tmp_path / "more"
    io.table(spark, FOLDER, "events").where("event_id % 6 < 3").coalesce(1).write.parquet(str(extra / "0"))
    got = {}

    def keep(batch, number):
        for r in batch.collect():
            got[r["event_type"], r["phi"]] = (r["n"], r["value"])

    for _ in range(2):
        source = spark.readStream.schema(SCHEMA).option("recursiveFileLookup", "true").parquet(str(extra)).select("event_type", "value")
        made = streams.stateful_quantiles(source, "value", 0.1, ["0.25", "0.5"], by=["event_type"])
        made.writeStream.outputMode("update").option("checkpointLocation", checkpoint).foreachBatch(keep).trigger(availableNow=True).start().awaitTermination()
        io.table(spark, FOLDER, "events").where("event_id % 6 >= 3").coalesce(1).write.mode("overwrite").parquet(str(extra / "1"))
    for (kind, phi), (n, v) in got.items():
        own = [r.value for r in events if r.event_type == kind]
        assert n == len(own) and sum(x < v for x in own) - 0.1 * n <= float(phi) * n <= sum(x <= v for x in own) + 0.1 * n


def test_late_rows_go_to_a_side_table(spark, tmp_path):
    used, folder = [], str(tmp_path / "late")
    split = streams.LateRows(lambda b, k: used.append((k, sorted(r.v for r in b.collect()))), folder)
    day = datetime(2024, 1, 1)
    for k, rows in enumerate([[(0, 1), (5, 2)], [(3, 3), (5, 4)], [(9, 5), (1, 6)]]):
        split(spark.createDataFrame([(day + timedelta(hours=h), v) for h, v in rows], "ts timestamp_ntz, v int"), k)
    assert used == [(0, [1, 2]), (1, [4]), (2, [5])]
    assert sorted(r.v for r in spark.read.parquet(folder).collect()) == [3, 6]


def test_rate_source(spark):
    q = io.ticking(spark, 50).writeStream.format("memory").queryName("ticks").start()
    try:
        q.processAllAvailable()
        assert q.isActive and spark.table("ticks").columns == ["timestamp", "value"]
    finally:
        q.stop()
    assert measure.max_batch_ms([{"batchDuration": 7}, {"batchDuration": 3}]) == 7


def test_sliding_medians(spark, files):
    phis = ["0.25", "0.5", "0.75"]
    state, strict = streams.SlidingSummary("value", 0.05, phis), streams.SlidingSummary("value", 0.05, phis, delay=timedelta(days=3650))
    for s in (state, strict):
        live(spark, files).select("ts", "value").writeStream.foreachBatch(s).trigger(availableNow=True).start().awaitTermination()
    assert state.answers() == strict.answers() and len(state.seen) == 6
    days = defaultdict(list)
    for r in io.table(spark, FOLDER, "events").collect():
        day = r.ts.replace(hour=0, minute=0, second=0, microsecond=0)
        for start in (day, day - timedelta(days=1)):
            days[start].append(r.value)
    assert [(day, n) for day, n, _ in state.answers()] == [(day, len(days[day])) for day in sorted(days)]
    for day, n, found in state.answers():
        for phi, v in zip(phis, found):
            less, equal = sum(x < v for x in days[day]), days[day].count(v)
            assert equal and less - 0.05 * n <= float(phi) * n <= less + equal - 1 + 0.05 * n


def test_sliding_windows_close(spark):
    def batch(*rows):
        return spark.createDataFrame([(datetime(2024, 1, d, 5), float(v)) for d, v in rows], "ts timestamp_ntz, value double")

    state = streams.SlidingSummary("value", 0.1, ["0.5"], delay=timedelta(0))
    state(batch((1, 1), (1, 2), (1, 3), (2, 9)), 0)
    state(batch((4, 5)), 1)
    state(batch((1, 100), (4, 6), (4, 7)), 2)  # the first row's windows are closed
    assert [(day.day, n, v) for day, n, v in state.answers()] == [(31, 3, [2.0]), (1, 4, [3.0]), (2, 1, [9.0]), (3, 3, [6.0]), (4, 3, [6.0])]
    assert min(state.panes) > 19724 and len(state.closed) == 3


def test_sliding_query_equals_sql(spark):
    import duckdb

    import __spark_entry__ as entry

    assert "stream_sliding_medians" not in entry.queries()  # it had counts only
    got = sorted(tuple(r) for r in entry.queries()["stream_window_median"](spark, FOLDER).select("day", "phi", "exact", "within_eps").collect())
    con = duckdb.connect()
    con.execute(f"create view events as select * from '{FOLDER}/events.parquet'")
    assert got and got == sorted(con.execute(f"select day, phi, exact, within_eps from ({entry.oracle_sql()['stream_window_median']})").fetchall())


def test_running_digest_compresses_on_doubling(spark, files):
    items = live(spark, files).selectExpr("cast(round(value * 100) as long) as item")
    state = streams.RunningDigest("item", 16, 0.1)
    items.writeStream.foreachBatch(state).trigger(availableNow=True).start().awaitTermination()
    assert state.n == 1000 and state.compressions <= 4
    events = io.table(spark, FOLDER, "events").selectExpr("cast(round(value * 100) as long) as item")
    assert measure.guarantee(measure.rank_error(events, "item", digest.query(state.digest(spark), grid(0.1))), 0.1).first()["ok"]


def test_stream_counters_survive_a_restart(spark, files, tmp_path):
    s = dyadic.params("signed", 16, 0.3)
    items = live(spark, files).selectExpr("cast(round(value * 100) as long) as item")
    got = {}

    def keep(batch, number):
        got.update({(r["level"], r["row"], r["bucket"]): r["c"] for r in batch.collect()})

    for _ in range(2):  # the second start finds nothing new
        q = streams.counters(items, s).writeStream.outputMode("complete").option("checkpointLocation", str(tmp_path / "state")).foreachBatch(keep).trigger(availableNow=True).start()
        q.awaitTermination()
    events = io.table(spark, FOLDER, "events").selectExpr("cast(round(value * 100) as long) as item")
    want = {(r["level"], r["row"], r["bucket"]): r["c"] for r in dyadic.build(events, s).collect()}
    assert {k: v for k, v in got.items() if v} == want


def test_late_and_repeated_rows(spark):
    df = io.table(spark, FOLDER, "events")
    assert streams.late_policy(df.unionByName(df), "ts", "1 hour", "event_id").count() == 1000


def test_stored_summaries(spark, tmp_path):
    df = io.table(spark, FOLDER, "lineitem")
    made = band.build(df, "l_extendedprice", 0.05)
    io.save(made, str(tmp_path / "s"))
    a, b = (sorted(map(tuple, band.query(x, grid(0.05)).collect())) for x in (made, io.load(spark, str(tmp_path / "s"))))
    assert a == b
    back = io.read(spark, "csv", _csv(df, tmp_path), "l_orderkey long, l_extendedprice double")
    assert back.count() == df.count()
    assert io.file_order(df).agg({"arrival": "max"}).first()[0] == df.count() - 1


def _csv(df, tmp_path):
    df.select("l_orderkey", "l_extendedprice").write.csv(str(tmp_path / "csv"))
    return str(tmp_path / "csv")
