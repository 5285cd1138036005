"""Streams give what the batch twin gives over the same files."""

from __future__ import annotations

from conftest import SF

from interplay.plans.fixtures import KINDS
from interplay.sources.tables import read_event_stream, table
from interplay.streaming import windows


def test_windows(spark, tmp_path):
    events = table(spark, SF, "events")
    events.repartitionByRange(3, "ts").sortWithinPartitions("ts").write.parquet(f"{tmp_path}/in")
    stream = read_event_stream(spark, f"{tmp_path}/in", events.schema.simpleString().removeprefix("struct<").removesuffix(">").replace(":", " "), 1)
    got = []
    q = windows.run_windows(stream, KINDS, [3, 7], "1 day", lambda df, _: got.extend(tuple(r) for r in df.collect()), f"{tmp_path}/state", watermark="40 days")
    q.awaitTermination(120)
    want = {(r["w_start"], r["mask"]): (r["rows"], round(r["c"], 9)) for r in windows.window_multi_information(events, KINDS, [3, 7], "1 day").collect()}
    seen = {(w, m): (n, round(c, 9)) for w, m, n, c in got}
    assert seen.items() <= want.items()


def test_replay_of_unordered_files(spark, tmp_path):
    """Files in no order of time, one at a time: the replay comes to what the batch has, the last window included."""
    events = table(spark, SF, "events")
    events.repartition(3, "event_id").write.parquet(f"{tmp_path}/in")
    schema = events.schema.simpleString().removeprefix("struct<").removesuffix(">").replace(":", " ")
    present = windows.presence(read_event_stream(spark, f"{tmp_path}/in", schema, 1), KINDS, "1 day", watermark=None).select("w_start", "user", "code")
    whole = windows.replayed(present, f"file://{tmp_path}/out", f"file://{tmp_path}/state", ["w_start", "user"])
    got = {(r["w_start"], r["mask"]): (r["rows"], round(r["c"], 9)) for r in windows.multi_information_of(windows.code_counts(whole), [3, 7]).collect()}
    assert got == {(r["w_start"], r["mask"]): (r["rows"], round(r["c"], 9)) for r in windows.window_multi_information(events, KINDS, [3, 7], "1 day").collect()}


def test_finished_windows_are_whole(spark, tmp_path):
    events = table(spark, SF, "events").orderBy("ts")
    events.repartitionByRange(4, "ts").write.parquet(f"{tmp_path}/in")
    stream = read_event_stream(spark, f"{tmp_path}/in", "event_id long, ts timestamp, user_id long, event_type string, value double, props string", 4)
    got = []
    q = windows.run_windows(stream, KINDS, [3], "1 day", lambda df, _: got.extend(tuple(r) for r in df.collect()), f"{tmp_path}/state", watermark="1 hour")
    q.awaitTermination(120)
    want = {(r["w_start"], r["mask"]): (r["rows"], round(r["c"], 9)) for r in windows.window_multi_information(table(spark, SF, "events"), KINDS, [3], "1 day").collect()}
    seen = {(w, m): (n, round(c, 9)) for w, m, n, c in got}
    assert len(seen) > 5 and seen.items() <= want.items()


def test_sliding_and_sessions(spark):
    events = table(spark, SF, "events")
    once, twice = windows.presence(events, KINDS, "1 day"), windows.presence(events, KINDS, "1 day", "12 hours")
    assert twice.count() > once.count()
    assert windows.session_presence(events, KINDS, "6 hours").agg({"events": "sum"}).first()[0] == events.count()
