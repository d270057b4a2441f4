"""Sources, SQL surface, streaming, and the driver contract."""

import numpy as np

import __spark_entry__
from eventstates import sqlapi
from eventstates.operators.decode import decode
from eventstates.plans import relational, workloads
from eventstates.plans.machine import random_machine
from eventstates.sources import logs
from eventstates.streaming.ticks import OnlineDecoder
from tests.test_decode import timeline


def test_sql_surface(spark):
    sqlapi.register(spark)
    present = np.random.default_rng(1).integers(0, 2, (40, 3)).astype(np.uint8)
    line = timeline(spark, present, 100, [0] * 25 + [1] * 15)
    machine = random_machine(2, 3, seed=1)
    line.ticks.select("seq_id", "t", "present").createOrReplaceTempView("ticks")
    got = spark.sql("SELECT * FROM decode_states(TABLE(ticks), :machine)", args={"machine": machine.to_json()})
    assert sorted(map(tuple, got.collect())) == sorted((r["seq_id"], r["t"], r["state"]) for r in decode(line, machine).collect())
    got.createOrReplaceTempView("path")
    spark.sql("SELECT * FROM segments_of(TABLE(path))").createOrReplaceTempView("segments")
    back = spark.sql("SELECT seq_id, x.t, x.state FROM segments, LATERAL expand_states(CAST(start_t AS INT), CAST(end_t AS INT), CAST(state AS INT)) x")
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, got.collect()))
    bits = spark.sql("SELECT observation_bits(present, :machine) AS b FROM ticks LIMIT 1", args={"machine": machine.to_json()}).first()["b"]
    assert len(bits) == 2 and min(bits) >= 0


def test_online_decoding_equals_batch_with_a_long_lag():
    present = np.random.default_rng(2).integers(0, 2, (50, 3)).astype(np.uint8)
    machine = random_machine(3, 3, seed=2)
    online, out = OnlineDecoder(machine, 1000), []
    for x in present:
        out += online.push(x)
    out += online.close()
    from eventstates.operators.decode import Decoder

    decoder = Decoder(machine)
    score, back = decoder.forward(present, None)
    assert [s for _, s in out] == decoder.path(back, int(score.argmin()))[0].tolist()
    short = OnlineDecoder(machine, 3)
    settled = [y for x in present for y in short.push(x)]
    assert [t for t, _ in settled] == list(range(1, 48))


def test_text_lines_are_parsed(spark):
    rows = spark.createDataFrame([("2024-01-02 03:04:05 [start] x",), ("noise",), ("2024-01-02 03:05:05 [stop] y",)], "value string")
    out = logs.parse_lines(rows, r"^(\S+ \S+) \[(\w+)\]").orderBy("ts").collect()
    assert [r["event"] for r in out] == ["start", "stop"]


def test_nulls_and_unknown_types_are_left_out(spark):
    from eventstates.operators.timeline import TimelineSpec, build_timeline

    events = spark.createDataFrame([(0, 1, "a"), (0, None, "a"), (0, 3, None), (0, 3, "zzz"), (0, 3, "b"), (0, 3, "b")], "seq_id long, ts long, event string")
    rows = build_timeline(events, TimelineSpec(width=1), ["a", "b"]).ticks.orderBy("t").collect()
    assert [(r["t"], list(r["present"])) for r in rows] == [(1, [0]), (2, []), (3, [1])]
    assert logs.unknown_symbols(events.filter("event is not null"), ["a", "b"]).collect()[0]["event"] == "zzz"


def test_contract(spark, tables):
    queries, oracles = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(oracles) <= set(queries) and len(queries) > 60
    assert __spark_entry__.entry(spark).columns == ["seq_id", "seg_no", "start_t", "end_t", "len", "state"]
    assert relational.alphabet(spark, tables).count() == 5
    assert workloads.tree_update(spark, tables).count() == 3


def test_reading_and_writing_logs(spark, tables, tmp_path):
    rows = logs.read_events(spark, f"{tables}/events.parquet", start="2024-01-01 00:00:00", end="2100-01-01 00:00:00")
    plan = rows._jdf.queryExecution().toString()
    assert "PushedFilters" in plan and "props" not in plan.split("ReadSchema")[-1] and rows.columns == ["seq_id", "ts", "event"]
    spark.createDataFrame([("2024-01-01 00:00:01", "a", 3)], "ts string, event_type string, user long").write.json(f"{tmp_path}/log")
    assert logs.read_events(spark, f"{tmp_path}/log", "json", seq="user").first()["seq_id"] == 3
    path = spark.createDataFrame([(s, t // 5, t, t % 2) for s in range(3) for t in range(10)], "seq_id long, block long, t long, state int")
    logs.write_path(path, f"{tmp_path}/path", 4)
    back = spark.read.parquet(f"{tmp_path}/path")
    assert "seq_bucket" in back.columns and back.select("seq_id", "block", "t", "state").exceptAll(path).count() == 0 == path.count() - back.count()
    from eventstates.operators.decode import path_to_segments

    segments = path_to_segments(path)
    logs.write_segments(segments, "segments_by_sequence", 4)
    table = spark.table("segments_by_sequence")
    plan = table.hint("merge").join(table.select("seq_id", "start_t"), "seq_id")._jdf.queryExecution().executedPlan().toString()
    assert table.count() == segments.count() and "Exchange" not in plan
    spark.sql("DROP TABLE segments_by_sequence")


def test_events_are_counted_while_they_pass(spark):
    events = spark.createDataFrame([(0, 1, "a"), (0, None, "b"), (0, 3, "zzz"), (0, 4, None)], "seq_id long, ts long, event string")
    passed, seen = logs.observed(events, ["a", "b"])
    assert passed.count() == 4 and seen.get == {"rows": 4, "without_time": 1, "unknown": 2}
