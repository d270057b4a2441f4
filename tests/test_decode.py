"""Decoding, counting and learning against worked numbers, exhaustive search and other partitionings."""

import itertools

import numpy as np
import pytest

from eventstates.functions import costs
from eventstates.operators.decode import Decoder, Stats, count_path, decode, path_stats, path_to_segments, segments_to_path
from eventstates.operators.fit import fit_independent, fit_tree, update_machine
from eventstates.operators.timeline import Timeline, TimelineSpec, build_timeline
from eventstates.plans.learn import LearnOptions, learn, merge_states
from eventstates.plans.machine import NEVER, StateMachine, predict_next, random_machine


def timeline(spark, present, block=100_000, seqs=None):
    seqs = [0] * len(present) if seqs is None else seqs
    seen, rows = {}, []
    for s, x in zip(seqs, present):
        seen[s] = t = seen.get(s, 0) + 1
        rows.append((s, (t - 1) // block, t, [int(j) for j in np.flatnonzero(x)]))
    ticks = spark.createDataFrame(rows, "seq_id long, block long, t long, present array<int>")
    return Timeline(ticks, [f"e{j}" for j in range(present.shape[1])], TimelineSpec(block_ticks=block)).persist()


def worked():
    present = np.array([[1, 0]] * 4 + [[0, 1]] * 4, np.uint8)
    states = np.array([0] * 4 + [1] * 4)
    return present, states


def test_worked_example():
    present, states = worked()
    stats = count_path(present, np.arange(1, 9), 0, states, None, random_machine(2, 2), False)
    occupancy, exact = fit_independent(stats, "occupancy"), fit_independent(stats, "exact")
    assert stats.event_bits(occupancy) == 0
    assert stats.switch_bits(occupancy) == pytest.approx(3) and stats.stay_bits(occupancy) == pytest.approx(2.490225, abs=1e-6)
    assert stats.objective(occupancy) == pytest.approx(5.490225, abs=1e-6)
    assert exact.init.tolist() == [1, 0] and exact.trans.tolist() == [[0.75, 0.25], [0, 1]]
    assert stats.objective(exact) == pytest.approx(3.245112, abs=1e-6)
    assert costs.model_bits(2, 2) == 4 and costs.unit_cost(8, 2) == 16
    assert (stats.objective(occupancy) + costs.model_bits(2, 2)) / costs.unit_cost(8, 2) == pytest.approx(0.593139, abs=1e-6)


def test_decoding_equals_exhaustive_search():
    rng = np.random.default_rng(5)
    for trial in range(30):
        k, m, n = rng.integers(1, 4), rng.integers(1, 4), rng.integers(1, 8)
        machine = random_machine(int(k), int(m), ("independent", "tree")[trial % 2], trial)
        present = rng.integers(0, 2, (n, m)).astype(np.uint8)
        decoder = Decoder(machine)
        score, back = decoder.forward(present, None)
        states, _ = decoder.path(back, int(score.argmin()))
        cost = machine.emissions(present)

        def total(path):
            out = decoder.start[path[0]] + cost[0, path[0]]
            for t in range(1, n):
                out += decoder.step[path[t - 1], path[t]] + cost[t, path[t]]
            return out

        assert total(states) == min(total(p) for p in itertools.product(range(k), repeat=int(n)))


def tick_by_tick(decoder, present, entry):
    cost = decoder.machine.emissions(present)
    score, back, fold = entry, np.zeros((len(present), decoder.machine.k), int), np.where(np.eye(decoder.machine.k, dtype=bool), 0, NEVER)
    for t, now in enumerate(cost):
        reach = None if score is None else score[:, None] + decoder.step
        if reach is not None:
            back[t] = reach.argmin(axis=0)
        score = (decoder.start if reach is None else reach.min(axis=0)) + now
        score = np.where(score >= NEVER, NEVER, score - score.min())
        fold = (fold[:, :, None] + decoder.step[None]).min(axis=1) + now
        fold = np.where(fold >= NEVER, NEVER, fold - (fold.min() if fold.min() < NEVER else 0))
    return score, back, fold


@pytest.mark.parametrize("kind", ["any", "sticky", "some moves only", "never moves"])
def test_strips_give_the_sequential_scores(kind):
    rng = np.random.default_rng(8)
    for trial in range(12):
        k, m, n = int(rng.integers(2, 7)), int(rng.integers(1, 70)), int(rng.integers(1, 2500))
        machine = random_machine(k, m, ("independent", "tree")[trial % 2], trial)
        if kind == "sticky":
            machine.trans[:] = np.full((k, k), 1e-6 / k) + (1 - 1e-6) * np.eye(k)
        elif kind == "some moves only":
            machine.trans[rng.random((k, k)) < 0.4] = 0
            machine.trans[np.arange(k), np.arange(k)] = 0.5
            machine.init[:] = np.eye(k)[0]
        elif kind == "never moves":
            machine.trans[:] = np.eye(k)
        present = (rng.random((n, m)) < np.repeat(rng.random((n // 50 + 1, m)), 50, axis=0)[:n]).astype(np.uint8)
        entry = None if trial % 3 else np.where(np.arange(k) == trial % k, 0, np.where(rng.random(k) < 0.3, NEVER, rng.integers(0, 10**7, k)))
        decoder = Decoder(machine)
        score, back, fold = tick_by_tick(decoder, present, entry)
        found = decoder.forward(present, entry)
        assert np.array_equal(found[0], score) and np.array_equal(found[1], back)
        assert np.array_equal(decoder.forward(present, entry, False)[0], score) and np.array_equal(decoder.transfer(present), fold)


def test_impossible_paths_are_refused():
    machine = StateMachine.independent([1, 0], np.eye(2), [[1.0], [0.5]])
    present = np.ones((500, 1), np.uint8)
    assert Decoder(machine).forward(present, None)[0].tolist() == [0, NEVER]
    present[333] = 0
    with pytest.raises(ValueError):
        Decoder(machine).forward(present, None)


def test_blocks_give_the_sequential_path(spark):
    rng = np.random.default_rng(6)
    present = (rng.random((60, 3)) < np.repeat(rng.random((6, 3)), 10, axis=0)).astype(np.uint8)
    for machine in (random_machine(3, 3, "independent", 1), random_machine(3, 3, "tree", 2, 5.0)):
        paths, stats = [], []
        for block in (60, 13, 5, 1):
            line = timeline(spark, present, block)
            paths.append([(r["t"], r["state"]) for r in decode(line, machine).orderBy("t").collect()])
            stats.append(path_stats(line, machine, True))
            line.unpersist()
        assert all(p == paths[0] for p in paths)
        assert all(np.array_equal(a, b) for s in stats for a, b in zip(s.arrays(), stats[0].arrays())) and len({s.mark for s in stats}) == 1


def test_bits_equal_minus_log_probability(spark):
    rng = np.random.default_rng(7)
    for family in ("independent", "tree"):
        machine = random_machine(3, 4, family, 3)
        present = rng.integers(0, 2, (40, 4)).astype(np.uint8)
        decoder = Decoder(machine)
        score, back = decoder.forward(present, None)
        states, _ = decoder.path(back, int(score.argmin()))
        stats = count_path(present, np.arange(1, 41), 0, states, None, machine, True)
        log2p = np.log2(machine.init[states[0]]) + np.log2(machine.trans[states[:-1], states[1:]]).sum()
        for x, s in zip(present, states):
            for j in range(4):
                up = machine.parent[s, j] >= 0 and x[machine.parent[s, j]]
                p = (machine.if_present if up else machine.if_absent)[s, j]
                log2p += np.log2(p if x[j] else 1 - p)
        assert stats.objective(machine) == pytest.approx(-log2p, rel=1e-9)


@pytest.mark.parametrize("family", ["independent", "tree"])
def test_objective_never_rises_in_exact_mode(spark, family):
    rng = np.random.default_rng(8)
    present = (rng.random((300, 5)) < np.repeat(rng.random((10, 5)), 30, axis=0)).astype(np.uint8)
    line = timeline(spark, present, 128)
    for options in (LearnOptions(dynamics="exact"), LearnOptions(dynamics="exact", tree="exact"), LearnOptions(dynamics="exact", floor=0.01)):
        result = learn(line, random_machine(5, 5, family, 4), options)
        assert all(b <= a + 1e-3 for a, b in zip(result.trace, result.trace[1:]))
        assert result.n_states <= 5 and (result.stats.n > 0).all()
    merged = merge_states(learn(line, random_machine(5, 5, family, 4)), line)
    assert merged.n_states <= 5
    line.unpersist()


def test_segments_and_back(spark):
    rng = np.random.default_rng(9)
    present = rng.integers(0, 2, (50, 2)).astype(np.uint8)
    line = timeline(spark, present, 7, [0] * 30 + [1] * 20)
    path = decode(line, random_machine(3, 2, seed=5))
    segments = path_to_segments(path)
    back = {(r["seq_id"], r["t"]): r["state"] for r in segments_to_path(segments, 7).collect()}
    assert back == {(r["seq_id"], r["t"]): r["state"] for r in path.collect()}
    rows = segments.orderBy("seq_id", "seg_no").collect()
    assert all(a["state"] != b["state"] for a, b in zip(rows, rows[1:]) if a["seq_id"] == b["seq_id"])


def test_edges(spark):
    for present in (np.zeros((1, 1), np.uint8), np.ones((1, 1), np.uint8), np.ones((20, 2), np.uint8), np.zeros((20, 2), np.uint8)):
        line = timeline(spark, present)
        result = learn(line, random_machine(1, present.shape[1]))
        assert result.stats.event_bits(result.machine) == 0
        assert costs.compression_ratio(0.0, len(present), present.shape[1]) == (None if present.shape[1] == 1 else 0)
    empty = spark.createDataFrame([], "seq_id long, ts long, event string")
    line = build_timeline(empty, TimelineSpec(width=1), ["a", "b"]).persist()
    assert learn(line, random_machine(2, 2)).stats.ticks == 0
    assert Stats.zero(2, 2).objective(random_machine(2, 2)) == 0


def test_machine_round_trip_and_prediction():
    machine = random_machine(3, 4, "tree", 6)
    assert StateMachine.from_json(machine.to_json()).same(machine)
    assert predict_next(machine, 1, 3).sum() == pytest.approx(1)


def test_tree_without_dependence_equals_independent_and_copies_cost_nothing():
    rng = np.random.default_rng(10)
    a = rng.integers(0, 2, 200)
    present = np.stack([a, a, 1 - a], axis=1).astype(np.uint8)
    machine = random_machine(1, 3, "tree", 1)
    stats = count_path(present, np.arange(1, 201), 0, np.zeros(200, int), None, machine, True)
    fitted = update_machine(stats, machine, tree="exact")
    assert stats.event_bits(fitted) == pytest.approx(costs.count_bits(a.sum(), 200 - a.sum()))
    chain = fit_tree(stats, np.array([[-1, 0, 1]]))
    assert stats.event_bits(chain) == pytest.approx(stats.event_bits(fitted))
