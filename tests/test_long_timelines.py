"""Timelines that the program does not hold: packed chunks, edges of blocks, the timeline of texts."""

from threading import Barrier

import numpy as np
import pytest
from pyspark.sql import functions as F

from eventstates.operators import baselines, cluster
from eventstates.operators import decode as decoding
from eventstates.operators import timeline as timelines
from eventstates.operators.blocks import Packed, pack, packed_of, unpack
from eventstates.operators.decode import Decoder, block_exits, each_alone, edge_exits, path_stats
from eventstates.operators.segment import Segments, heap_merge, merge_gains, plain_bits, run_segments
from eventstates.operators.timeline import Chunk, LocalLog, TimelineSpec, build_timeline
from eventstates.plans import workloads
from eventstates.plans.machine import NEVER, random_machine
from eventstates.sources import logs

from tests.test_decode import timeline


@pytest.fixture
def unheld(monkeypatch):
    monkeypatch.setattr(timelines, "MOST_HELD", -1)


def changing(n, m, seed=4):
    rng = np.random.default_rng(seed)
    return (rng.random((n, m)) < np.repeat(rng.random((n // 40 + 1, m)), 40, axis=0)[:n]).astype(np.uint8)


@pytest.mark.parametrize("n,block", [(1500, 300), (1001, 200), (640, 128), (700, 650)])
@pytest.mark.parametrize("kind", ["any", "sticky", "some moves only", "never moves"])
def test_edges_give_the_entries_and_exits_of_whole_passes(spark, unheld, monkeypatch, n, block, kind):
    present = changing(n, 4)
    line = timeline(spark, present, block)
    for trial in range(2):
        machine = random_machine(4, 4, ("independent", "tree")[trial], trial, 5.0 if kind == "sticky" else 0.0)
        if kind == "some moves only":
            machine.trans[np.random.default_rng(trial).random((4, 4)) < 0.4] = 0
            machine.trans[np.arange(4), np.arange(4)] = 0.5
            machine.if_absent[1, 2] = machine.if_absent[2, 0] = 0
        elif kind == "never moves":
            machine.trans[:] = np.eye(4)
        near, stats = edge_exits(line, machine), path_stats(line, machine, True)
        assert kind == "some moves only" or (near is None) == (kind == "never moves")
        with monkeypatch.context() as patch:
            patch.setattr(decoding, "edge_exits", lambda line, machine: None)
            far = block_exits(line, machine)
        last = max(far)
        assert near is None or near == far | {last: (far[last][0], None)}
        whole = path_stats(LocalLog(present, line.alphabet), machine, True)
        assert stats.pack() == whole.pack()
    line.unpersist()


def test_a_round_over_a_long_timeline_is_one_job(spark, unheld):
    line, machine = timeline(spark, changing(2000, 3), 500), random_machine(3, 3, seed=1)
    path_stats(line, machine)  # packs the ticks
    spark.sparkContext.setJobGroup("one round", "")
    path_stats(line, machine, long=True)
    jobs = spark.sparkContext.statusTracker().getJobIdsForGroup("one round")
    spark.sparkContext.setJobGroup("other", "")
    line.unpersist()
    assert len(jobs) == 1  # three before


def test_packed_chunks_come_back_whole(spark, unheld):
    rng = np.random.default_rng(2)
    size = np.array([1, 5, 3, 7])
    for t in (np.concatenate([np.arange(n) + 1 for n in size]), np.cumsum(rng.integers(1, 4, 16)), np.arange(16) + 100):
        seq, block = np.repeat([3, 3, -2, 9], size), np.repeat([0, 1, 0, 0], size)
        chunk = Chunk.of(seq, block, t, (rng.random((16, 11)) < 0.5).astype(np.uint8))
        back = unpack(pack(chunk), 11)
        for name in ("seq", "block", "first", "t", "present"):
            assert np.array_equal(getattr(back, name), getattr(chunk, name))
        assert all(np.array_equal(a, b) for a, b in zip(back.distinct(), chunk.distinct()))
        parts = [*Packed([pack(chunk)], 11).blocks]
        assert [x[:2] for x in parts] == [(3, 0), (3, 1), (-2, 0), (9, 0)] and np.array_equal(np.concatenate([x[3] for x in parts]), chunk.present)
    line = timeline(spark, changing(900, 3), 100)
    log = packed_of(line)
    assert log.long == [(0, b, 100) for b in range(9)] and packed_of(line) is log
    assert max(log.rdd.mapPartitions(lambda x: [len([*x])]).collect()) <= -(-log.rdd.count() // log.rdd.getNumPartitions())  # dealt out evenly
    line.unpersist()


@pytest.mark.parametrize("texts", [None, ["x\n\nThe house\nla casa, THE\n", None, "", "von\tund\n123\nund", "none"], ["x", None], []])
def test_lines_of_texts_make_the_timeline_of_the_text_log(spark, tables, tmp_path, texts):
    if texts is not None:
        tables = str(tmp_path)
        spark.createDataFrame([(4095 + k, "en", x) for k, x in enumerate(texts)], "doc_id long, lang string, text string").write.parquet(f"{tables}/documents.parquet")
    wanted = build_timeline(logs.text_log(spark, tables), TimelineSpec(width=1), logs.stop_words())
    found = workloads.text_line(spark, tables)
    assert found.ticks.dtypes == wanted.ticks.dtypes and found.alphabet == wanted.alphabet and found.spec == wanted.spec
    assert found.ticks.orderBy("t").collect() == wanted.ticks.orderBy("t").collect()
    lines = logs.text_lines(spark, tables).select("t", "lang").orderBy("t")
    assert logs.text_langs(spark, tables).orderBy("t").collect() == lines.collect()
    found.unpersist()
    dealt = [x for x in logs.text_bins(spark, tables).filter(F.size("present") > 0)._jdf.queryExecution().executedPlan().toString().split("\n") if "Exchange" in x]
    assert dealt and not any("text#" in x or "lines#" in x for x in dealt)


def test_merges_of_the_baseline_are_those_of_the_general_heap():
    present = changing(1200, 9)
    runs = run_segments(0, np.arange(1, 1201), present)
    parts = Segments(np.arange(len(runs)) // 100, runs.start, runs.size, runs.ones)  # sequences are never joined
    cost, priced = baselines.PiecewiseCost(1200, 9), []
    one = baselines.one_cost(cost)

    def counted(size, ones):
        priced.append(size)
        return one(size, ones)

    for segments in (runs, parts, Segments(*(x[:1] for x in (runs.seq, runs.start, runs.size, runs.ones))), Segments(*(x[:0] for x in (runs.seq, runs.start, runs.size, runs.ones)))):
        priced.clear()
        found, wanted = merge_gains(segments, counted), heap_merge(segments, 1, baselines.local_cost(cost, "greedy"), stop_at_gain=True)
        for name in ("seq", "start", "size", "ones"):
            assert np.array_equal(getattr(found, name), getattr(wanted, name)) and getattr(found, name).dtype == getattr(wanted, name).dtype
        merges = len(segments) - len(found)
        assert len(priced) <= 2 * len(segments) + 2 * merges  # no union is priced again when it comes about


@pytest.mark.parametrize("m", [1, 5, 8, 9, 20])
def test_merges_down_to_a_number_are_those_of_the_general_heap(m):
    present = changing(900, m)
    runs = run_segments(0, np.arange(1, 901), present)
    parts = Segments(np.arange(len(runs)) // 100, runs.start, runs.size, runs.ones)  # sequences are never joined
    general = lambda size, ones: plain_bits(size, ones)
    for segments, target in ((runs, 20), (runs, 1), (parts, 3), (Segments(*(x[:0] for x in (runs.seq, runs.start, runs.size, runs.ones))), 1)):
        found, wanted = heap_merge(segments, target), heap_merge(segments, target, general)
        for name in ("seq", "start", "size", "ones"):
            assert np.array_equal(getattr(found, name), getattr(wanted, name)) and getattr(found, name).dtype == getattr(wanted, name).dtype


@pytest.mark.parametrize("kind", ["any", "sticky", "some moves only", "never moves", "out of range"])
@pytest.mark.parametrize("n", [1, 2, 33, 2000])
def test_paths_are_traced_without_a_table_of_all_states(n, kind):
    present, machine = changing(n + 40, 4)[:n], random_machine(5, 4, "tree", 3, 9.0 if kind == "sticky" else 0.0)
    if kind in ("some moves only", "never moves"):
        machine.trans = np.where(np.eye(5, dtype=bool) | (np.arange(5)[:, None] + 1 == np.arange(5)) & (kind[0] == "s"), machine.trans, 0)
    if kind == "out of range":  # more than scores of 32 bits hold
        machine.trans = np.where(np.eye(5, dtype=bool), machine.trans, 1e-300)
    decoder = Decoder(machine)
    seen = decoder.observed(present)
    for entry in (None, np.array([0, 5_000_000, NEVER, 7, 90_000_000])):
        score, back = decoder.forward(present, entry)
        for exit_state in (None, *np.flatnonzero(score < NEVER).tolist()):
            states, before = decoder.path(back, int(score.argmin()) if exit_state is None else exit_state)
            found, ahead = decoder.best_path(entry, exit_state, seen)
            assert np.array_equal(found, states) and (entry is None or ahead == before)


def test_blocks_of_a_long_timeline_are_cut_once_for_both_families(spark, unheld, monkeypatch):
    present = changing(900, 5)
    line = timeline(spark, present, 300)
    machines = [cluster.clustered_machine(line, 3, 40, family, seed=1) for family in ("independent", "tree")]
    assert line.held() is None and len(line.packed._marks) == 1
    monkeypatch.setattr(timelines, "MOST_HELD", 200_000)
    short = timeline(spark, present, 300)
    for family, machine in zip(("independent", "tree"), machines):
        wanted = cluster.clustered_machine(short, 3, 40, family, seed=1)
        assert machine.family == wanted.family and all(np.allclose(a, b) for a, b in zip(machine.arrays(), wanted.arrays()))


def test_jobs_over_a_long_timeline_run_side_by_side(spark, unheld):
    line, both = timeline(spark, changing(300, 3), 100), Barrier(2)

    def work(line, name):
        both.wait(30)
        return path_stats(line, random_machine(2, 3, seed=name)).ticks

    assert each_alone(line, [1, 2], work, lambda name, found: (name, found)) == [(1, 300), (2, 300)]


@pytest.mark.parametrize("m", [1, 5, 63, 64, 70])
def test_types_of_a_bin_are_the_same_as_bits_and_as_a_set(spark, m):
    names = [f"e{j:02d}" for j in range(m)]
    rows = [(0, t, e) for t in (1, 2, 5) for j, e in enumerate([*names, "unknown", None]) if (j * 7 + t) % 3 or j == m - 1] * 2
    line = build_timeline(spark.createDataFrame(rows, "seq_id long, ts long, event string"), TimelineSpec(width=1), names, once=True)
    wanted = {t: sorted({names.index(e) for _, x, e in rows if x == t and e in names}) for t in range(1, 6)}
    assert line.kept and {r["t"]: r["present"] for r in line.ticks.collect()} == wanted
    line.unpersist()
