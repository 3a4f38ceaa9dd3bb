"""Streams: any cutting into micro-batches, restarts, late and repeated files, sinks."""

import os
import time

import pytest
from pyspark.sql import functions as F

from pulsegraph.functions.expressions import DAY_US, micros
from pulsegraph.plans import catalog, measures
from pulsegraph.sources import tables
from pulsegraph.streaming import jobs

SF = "/root/testdata/sf0.001"


def batch_days(spark):
    days = tables.load(spark, SF, "events").groupBy((micros("ts") / DAY_US).cast("bigint").alias("d")).count().collect()
    return {r["d"] * DAY_US: r["count"] for r in days}


@pytest.mark.parametrize("files", [1, 3, 7])
def test_micro_batches_of_any_size_agree(spark, rows, files):
    grid = lambda us: catalog.A.day_grid(us, catalog.FIRST_DAY, catalog.LAST_DAY, DAY_US, catalog.LIFE)
    ranked, live = jobs.activity_topk(spark, jobs.replay_events(spark, SF, files), grid, 3)
    assert rows(catalog._out(ranked)) == rows(catalog.QUERIES["activity_topk_daily"](spark, SF))
    assert live.select("at_us").distinct().count() == files


def test_restart_goes_on(spark, tmp_path):
    """The second run reads the files that came after the first, with the state of the first."""
    path = jobs.replay_events(spark, SF, 6)
    parts = sorted(p for p in (tmp_path.__class__(path.removeprefix("file://"))).glob("part-*"))
    parts.sort(key=lambda p: p.stat().st_mtime_ns)
    source = tmp_path / "source"
    source.mkdir()
    out, folder = str(tmp_path / "out"), str(tmp_path / "checkpoint")
    seen = []
    for some in (parts[:3], parts[3:]):
        for p in some:
            (source / p.name).write_bytes(p.read_bytes())
            now = time.time() + parts.index(p)  # file streams read in the order of these times
            os.utime(source / p.name, (now, now))
        got = jobs.closed_windows(spark, str(source), out=out, folder=folder)
        seen.append({r["window_us"]: r["n"] for r in got.collect()})
    want = batch_days(spark)
    last = max(want)
    assert len(seen[0]) < len(seen[1]) and seen[1] == {d: n for d, n in want.items() if d in seen[1]} and set(want) - set(seen[1]) <= {last, last - DAY_US}


def test_late_files_are_dropped_and_counted(spark, tmp_path):
    events = tables.load(spark, SF, "events")
    cut = events.agg(F.percentile_approx(micros("ts"), 0.5)).first()[0]
    source = str(tmp_path / "late")
    # the watermark of a micro-batch drops late rows from the next but one on
    for part in (micros("ts").between(cut, cut + 5 * DAY_US), micros("ts") > cut + 5 * DAY_US):
        events.where(part).coalesce(1).write.mode("append").parquet(source)
    events.where(micros("ts") < cut - 5 * DAY_US).coalesce(1).write.mode("append").parquet(source)
    del jobs.progress[:]
    got = {r["window_us"]: r["n"] for r in jobs.closed_windows(spark, source).collect()}
    dropped = sum(s["numRowsDroppedByWatermark"] for p in jobs.progress for s in p["stateOperators"])
    assert dropped > 0 and all(d >= cut - DAY_US for d in got)
    assert measures.latency_report(jobs.progress)[-1]["running_mean"] > 0 and measures.state_report(jobs.progress)


def test_repeated_files_count_once(spark, tmp_path):
    events, source = tables.load(spark, SF, "events"), str(tmp_path / "twice")
    for _ in range(2):
        events.coalesce(1).write.mode("append").parquet(source)
    stream = tables.read_replay(spark, source).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    assert jobs._appended(stream.select("event_id")).count() == events.count()


def test_sinks_and_replay(spark, tmp_path, rows):
    events = tables.load(spark, SF, "events")
    tables.write_by_day(events, str(tmp_path / "days"))
    back = spark.read.parquet(str(tmp_path / "days"))
    assert rows(back.select(*events.columns)) == rows(events) and "day" in back.columns
    tables.write_replay(events, str(tmp_path / "replay"), 4)
    assert rows(spark.read.parquet(str(tmp_path / "replay"))) == rows(events)
    with pytest.raises(ValueError):
        from pulsegraph.sources.schemas import POSTS, conform

        conform(events, POSTS)


def test_ledger_state_survives_any_cutting(spark, rows):
    contribs = catalog.contributions(spark, SF, "uniform").select("us", F.col("kind").cast("int").alias("kind"), "post_id", "id")
    want = rows(catalog.QUERIES["ledger_timetable"](spark, SF))
    for files in (1, 6):
        assert rows(jobs.ledger_updates(spark, jobs.replay_rows(contribs, "contributions", files), 4)) == want


def test_timers_drop_dead_posts(spark):
    """Users who stop writing leave no state once the watermark has passed their post's life."""
    grid = lambda us: catalog.A.day_grid(us, catalog.FIRST_DAY, catalog.LAST_DAY, DAY_US, catalog.LIFE)
    day = lambda n: n * DAY_US
    events = [(1, day(1), 1, "signup"), (2, day(1), 2, "signup"), *[(10 + n, day(n), 3, "signup") for n in range(2, 25)]]
    path = tables.shared_folder(spark, "quiet")
    for lo, hi in ((1, 8), (8, 16), (16, 20), (20, 23), (23, 25)):
        some = [(i, u, t, us) for i, us, u, t in events if day(lo) <= us < day(hi)]
        df = spark.createDataFrame(some, "event_id long, user_id long, event_type string, us long")
        df = df.select("event_id", F.timestamp_micros("us").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", F.lit(0.0).alias("value"), F.lit("{}").alias("props"))
        df.coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)
    del jobs.progress[:]
    jobs.activity_topk(spark, path, grid, 3)
    assert measures.state_report(jobs.progress)[0]["rows"] == 3 and measures.state_report(jobs.progress)[-1]["rows"] == 1


def test_comments_time_out(spark):
    """A comment whose time is over is dropped with its likers and ties; what comes later does not grow it."""
    day = DAY_US
    events = [(day, 7, None, None), (2 * day, 7, 1, 2), (3 * day, 7, 2, 3), (14 * day, 7, 1, 3), (4 * day, 8, None, None), (13 * day, 8, 1, 2), (30 * day, 9, None, None)]
    df = spark.createDataFrame(events, "us long, comment_id long, src long, dst long")
    got = {(r["comment_id"], r["us"] // day, r["size"]) for r in jobs.community_growth(spark, jobs.replay_rows(df, "routed", 10), 10 * day).collect()}
    assert got == {(7, 1, 1), (7, 2, 2), (8, 4, 1), (8, 13, 2), (9, 30, 1)}
    whole = {(r["comment_id"], r["size"]) for r in jobs.community_growth(spark, jobs.replay_rows(df, "routed", 3)).collect()}
    assert (7, 3) in whole
