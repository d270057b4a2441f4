"""Queries on tables so full, or so long, that they once gave other rows or no end."""

import datetime as dt
import time

import duckdb
import numpy as np
import pytest
from pyspark.errors import AnalysisException

import __spark_entry__
from eventstates.operators import baselines
from eventstates.operators import timeline as timelines
from eventstates.operators.decode import Decoder, Stats, _decoded, count_chunk, count_path, each_alone
from eventstates.operators.timeline import Chunk
from eventstates.plans.learn import PRESETS, summarize
from eventstates.plans.machine import random_machine
from eventstates.plans.workloads import OPTIONS
from tests.test_decode import timeline


@pytest.fixture(scope="module")
def full_hours(spark, tmp_path_factory):
    """Thirty days of events in which every hour has every type."""
    at = str(tmp_path_factory.mktemp("full"))
    kinds = ("click", "error", "purchase", "signup", "view")
    rows = [(5 * h + j, dt.datetime(2024, 1, 1) + dt.timedelta(hours=h, minutes=j), h % 7, e, 1.0, '{"k": %d}' % ((h * 5 + j * 3) % 100)) for h in range(720) for j, e in enumerate(kinds)]
    frame = spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string")
    frame.toPandas().astype({"ts": "datetime64[us]"}).to_parquet(f"{at}/events.parquet")
    return at


def by_sql(tables, name):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tables}/events.parquet'")
    found = con.execute(__spark_entry__.oracle_sql()[name])
    return [c[0] for c in found.description], sorted(found.fetchall())


@pytest.mark.parametrize("name", ["learn_independent_r3", "pooled_clusters"])
def test_states_and_clusters_that_run_empty_keep_the_numbers_of_the_others(spark, full_hours, name):
    columns, wanted = by_sql(full_hours, name)
    got = __spark_entry__.queries()[name](spark, full_hours)
    assert sorted(map(tuple, got.select(*columns).collect())) == wanted and len(wanted) == 5


def test_short_timelines_learn_the_same_here_without_jobs_and_where_they_lie(spark, monkeypatch):
    present = (np.random.default_rng(5).random((330, 5)) < np.r_[0.1, 0.9, 0.5, 0.3, 0.6]).astype(np.uint8)
    found = {}
    for most in (200_000, -1):
        monkeypatch.setattr(timelines, "MOST_HELD", most)
        line = timeline(spark, present, 100, [0] * 250 + [1] * 50 + [4] * 30)
        assert (line.held() is None) == (most < 0)
        spark.sparkContext.setJobGroup(f"learning{most}", "")
        learned = [summarize(line, 3, *PRESETS[name], 1, OPTIONS) for name in PRESETS]
        jobs = len(spark.sparkContext.statusTracker().getJobIdsForGroup(f"learning{most}"))
        spark.sparkContext.setJobGroup("other", "")
        assert (jobs == 0) == (most > 0)
        alone = each_alone(line, [*PRESETS], lambda line, name: summarize(line, 3, *PRESETS[name], 1, OPTIONS))
        base = baselines.piecewise_summary(line)
        found[most] = [(x.trace, x.rounds, x.ledger(), x.machine.to_json()) for x in learned] + [(base.total, base.n_segments)]
        assert [x.trace for x in alone] == [x.trace for x in learned]
    assert found[200_000] == found[-1]


@pytest.mark.parametrize("longest", [1, 40, 700])
def test_short_sequences_side_by_side_are_decoded_as_one_by_one(longest):
    rng = np.random.default_rng(longest)
    size = rng.integers(1, longest + 1, 60)
    n, first = int(size.sum()), np.cumsum(size) - size
    seq, t = np.repeat(np.arange(60) * 3 - 7, size), np.arange(n) - np.repeat(first, size) + 1
    present = (rng.random((n, 4)) < 0.5).astype(np.uint8)
    chunk, machine = Chunk.of(seq, np.zeros(n, np.int64), t, present), random_machine(3, 4, "tree", longest)
    decoder, total, wanted = Decoder(machine), Stats.zero(3, 4, True), []
    for a, k in zip(first, size):
        score, back = decoder.forward(present[a : a + k], None)
        wanted.append(decoder.path(back, int(score.argmin()))[0])
        total.add(count_path(present[a : a + k], t[a : a + k], int(seq[a]), wanted[-1], None, machine, True))
    states, before = _decoded(decoder, None, chunk)
    counted = count_chunk(chunk, states, before, machine, True)
    assert np.array_equal(states, np.concatenate(wanted)) and counted.pack() == total.pack()


def test_the_baseline_prices_long_logs_in_time():
    present = (np.random.default_rng(1).random((20_000, 5)) < 0.37).astype(np.uint8)
    began = time.process_time()
    assert baselines.piecewise_summary(timelines.LocalLog(present, list("abcde"))).n_segments >= 1
    assert time.process_time() - began < 12  # some 28 s before


@pytest.mark.parametrize("name,columns,least", [("planted_source", 4, 4), ("runtime_by_alphabet", 5, 25), ("runtime_by_states", 5, 25), ("random_start_hashed", 4, 15)])
def test_queries_that_made_their_data_up_read_the_events(spark, tmp_path, full_hours, name, columns, least):
    query = __spark_entry__.queries()[name]
    with pytest.raises(AnalysisException, match="PATH_NOT_FOUND"):
        query(spark, str(tmp_path)).collect()
    rows = query(spark, full_hours)
    assert len(rows.columns) == columns and rows.count() >= least
    if name == "planted_source":  # a tick per event, all of them given to segments of one state
        assert rows.agg({"ticks": "max"}).first()[0] <= 3600
    if name == "random_start_hashed":
        names, wanted = by_sql(full_hours, name)
        assert sorted(map(tuple, rows.select(*names).collect())) == wanted
