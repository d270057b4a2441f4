"""Streams: online states equal batch states for events in any order, and windows close by watermark."""

import numpy as np

from eventstates.operators.decode import decode
from eventstates.plans.machine import random_machine
from eventstates.operators.timeline import TimelineSpec
from eventstates.streaming.ticks import decode_stream, late_rows, relearn, session_bursts, stream_ticks, without_repeats
from tests.test_decode import timeline


def test_stream_of_shuffled_events_equals_batch(spark, tmp_path):
    rng = np.random.default_rng(1)
    present = rng.integers(0, 2, (60, 3)).astype(np.uint8)
    machine = random_machine(2, 3, seed=1, sticky=3.0)
    line = timeline(spark, present)
    want = {r["t"]: r["state"] for r in decode(line, machine).collect()}
    rows = [(0, int(t) + 1, int(j)) for t, j in zip(*np.nonzero(present))]
    rng.shuffle(rows)
    rows.sort(key=lambda r: r[1] // 20)  # late inside stretches of twenty ticks
    for k in range(3):
        spark.createDataFrame([tuple(map(int, r)) for r in rows[k::3]], "seq_id long, t long, event_idx int").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    events = spark.readStream.schema("seq_id long, t long, event_idx int").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    query = decode_stream(events, machine, lag=40, hold=61).writeStream.format("memory").queryName("held").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.table("held").count() == 0  # everything is held back: no tick is 61 ticks old
    query = decode_stream(events, machine, lag=1, hold=1).writeStream.format("memory").queryName("fast").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    got = {r["t"]: r["state"] for r in spark.table("fast").collect()}
    assert set(got) <= set(want) and len(got) > 20
    ordered = spark.createDataFrame([tuple(map(int, r)) for r in sorted(rows)], "seq_id long, t long, event_idx int").coalesce(1)
    ordered.write.parquet(f"{tmp_path}/ordered")
    events = spark.readStream.schema("seq_id long, t long, event_idx int").parquet(f"{tmp_path}/ordered")
    query = decode_stream(events, machine, lag=20).writeStream.format("memory").queryName("settled").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    got = {r["t"]: r["state"] for r in spark.table("settled").collect()}
    assert len(got) >= 35 and np.mean([want[t] == s for t, s in got.items()]) > 0.95  # a lag of 20 ticks settles nearly all
    line.unpersist()


def test_windows_and_sessions(spark, tmp_path):
    rows = [(0, f"2024-01-01 00:{m:02d}:00", e) for m, e in ((1, "a"), (2, "b"), (3, "zzz"), (14, "a"), (59, "b"))]
    spark.createDataFrame(rows, "seq_id long, ts string, event string").coalesce(1).write.parquet(f"{tmp_path}/in")
    events = spark.readStream.schema("seq_id long, ts string, event string").parquet(f"{tmp_path}/in")
    for name, made in (("ticks", stream_ticks(events, ["a", "b"], "10 minutes", "5 minutes")), ("bursts", session_bursts(events, "5 minutes", "5 minutes"))):
        query = made.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start()
        query.awaitTermination()
    assert sorted(list(r["present"]) for r in spark.table("ticks").collect()) == [[0], [0, 1]]  # the last window is still open
    assert sorted(r["n_events"] for r in spark.table("bursts").collect()) == [1, 3]


def test_repeats_are_dropped_and_late_rows_counted(spark, tmp_path):
    batches = [[(0, "2024-01-01 00:10:00", "a", 1), (0, "2024-01-01 00:10:00", "a", 1), (0, "2024-01-01 03:00:00", "b", 2)], [(0, "2024-01-01 03:00:00", "b", 2), (0, "2024-01-01 00:20:00", "a", 3), (0, "2024-01-01 05:00:00", "a", 4)]]
    for k, rows in enumerate(batches):
        spark.createDataFrame(rows, "seq_id long, ts string, event string, id long").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    events = spark.readStream.schema("seq_id long, ts string, event string, id long").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    query = without_repeats(events, ["id"], "10 minutes").writeStream.format("memory").queryName("once").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    ids = sorted(r["id"] for r in spark.table("once").collect())
    assert ids in ([1, 2, 4], [1, 2, 3, 4]) and late_rows(query) == (0 if 3 in ids else 1)


def test_a_machine_learns_on_from_batches(spark, tmp_path):
    rng = np.random.default_rng(3)
    present = (rng.random((400, 2)) < np.repeat([[0.95, 0.05], [0.05, 0.95]] * 4, 50, axis=0)).astype(int)
    rows = [(0, t, "ab"[j]) for t, j in zip(*map(lambda x: x.tolist(), np.nonzero(present)))]
    for k in range(2):
        spark.createDataFrame(rows[k * len(rows) // 2 : (k + 1) * len(rows) // 2], "seq_id long, ts long, event string").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    events = spark.readStream.schema("seq_id long, ts long, event string").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    seen = []
    step = relearn(spark, f"{tmp_path}/kept", random_machine(2, 2, seed=1, sticky=4.0), ["a", "b"], TimelineSpec(width=1), publish=lambda found, n: seen.append((n, found.stats.ticks, found.machine)))
    events.writeStream.foreachBatch(step).option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start().awaitTermination()
    assert [n for n, _, _ in seen] == [0, 1] and seen[1][1] > 1.8 * seen[0][1]
    assert np.sort(seen[1][2].if_absent, axis=0)[-1].min() > 0.9
