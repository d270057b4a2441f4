"""Trees, segmentation, clustering, the baseline, the generator and the sweeps."""

import itertools

import numpy as np
import pytest

from eventstates.functions import costs
from eventstates.operators import baselines, cluster, metrics
from eventstates.operators.cluster import cluster_models, clustered_machine, conditional_models, segment_stats
from eventstates.operators.fit import fit_tree, post_order, tree_weight, tree_weights, update_tree_exact, update_tree_greedy
from eventstates.operators.segment import Segments, batch_merge, bottom_up_segments, heap_merge, run_segments
from eventstates.operators.timeline import LocalLog, TimelineSpec, build_timeline
from eventstates.plans import workloads
from eventstates.plans.learn import LearnOptions, learn, merge_states, summarize
from eventstates.plans.machine import StateMachine, random_machine, random_tree
from eventstates.sources.planted import SynthSpec, planted_machine, segment_presence


def is_tree(parent):
    roots = [j for j, p in enumerate(parent) if p < 0]
    for j in range(len(parent)):
        steps = 0
        while parent[j] >= 0:
            j, steps = parent[j], steps + 1
            if steps > len(parent):
                return False
    return len(roots) == 1


def weights(rng, m, n=200):
    x = (rng.random((n, m)) < rng.random(m)).astype(float)
    x[:, 1:] = np.where(rng.random((n, m - 1)) < 0.4, x[:, :-1], x[:, 1:])
    return tree_weights(n, x.sum(axis=0).astype(int), (x.T @ x).astype(int))


def test_tree_updates_give_trees_that_weigh_no_less():
    rng = np.random.default_rng(1)
    for trial in range(200):
        m = int(rng.integers(2, 9))
        root, edge = weights(rng, m)
        old = random_tree(m, rng)
        exact = update_tree_exact(root, edge)
        for ties, candidate in itertools.product(("strict", "literal"), (False, True)):
            new = update_tree_greedy(old, root, edge, ties, candidate)
            assert is_tree(new) and tree_weight(old, root, edge) - 1e-6 <= tree_weight(new, root, edge) <= tree_weight(exact, root, edge) + 1e-6
        assert is_tree(exact)


def test_exact_tree_equals_all_trees():
    rng = np.random.default_rng(2)
    root, edge = weights(rng, 4)
    every = [np.array(p) for p in itertools.product(range(-1, 4), repeat=4) if is_tree(list(p))]
    assert tree_weight(update_tree_exact(root, edge), root, edge) == pytest.approx(max(tree_weight(p, root, edge) for p in every))


def test_edge_gain_is_symmetric():
    root, edge = weights(np.random.default_rng(3), 6)
    gain = edge - root[None, :]
    np.fill_diagonal(gain, 0)
    assert np.allclose(gain, gain.T, atol=1e-8) and (gain > -1e-8).all()


def test_factorisation_of_a_tree_of_five():
    parent = np.array([2, 2, -1, 0, 0])  # root 3, parents 1->3, 2->3, 4->1, 5->1 in numbers from 1
    assert is_tree(parent) and post_order(parent)[-1] == 2
    rng = np.random.default_rng(4)
    p, q = rng.random((1, 5)), rng.random((1, 5))
    machine = StateMachine(np.ones(1), np.ones((1, 1)), parent[None, :], np.where(parent < 0, q, p), q, "tree")
    every = np.array(list(itertools.product((0, 1), repeat=5)))
    assert (2.0 ** (-machine.emissions(every)[:, 0] / 1e6)).sum() == pytest.approx(1, abs=1e-4)


def test_merge_penalties_and_strategies():
    rng = np.random.default_rng(5)
    present = (rng.random((120, 4)) < np.repeat(rng.random((6, 4)), 20, axis=0)).astype(np.uint8)
    runs = run_segments(0, np.arange(1, 121), present)
    for make in (heap_merge, batch_merge):
        found = make(runs, 6)
        assert len(found) == 6 and found.size.sum() == 120 and (found.ones.sum(axis=0) == present.sum(axis=0)).all()
        assert found.event_bits() >= runs.event_bits() - 1e-9
    # step by step, the cheapest pair first
    size, ones = runs.size.tolist(), [x.copy() for x in runs.ones]
    while len(size) > 6:
        bits = lambda n, x: costs.count_bits(x, n - x).sum()
        extra = [round(bits(size[i] + size[i + 1], ones[i] + ones[i + 1]) - bits(size[i], ones[i]) - bits(size[i + 1], ones[i + 1]), 6) for i in range(len(size) - 1)]
        assert min(extra) >= 0
        k = int(np.argmin(extra))
        size[k : k + 2], ones[k : k + 2] = [size[k] + size[k + 1]], [ones[k] + ones[k + 1]]
    assert heap_merge(runs, 6).size.tolist() == size


def test_clusters_of_clear_groups():
    rng = np.random.default_rng(6)
    p = np.vstack([np.clip(c + rng.normal(0, 0.01, (10, 3)), 0, 1) for c in ([0.1, 0.9, 0.1], [0.9, 0.1, 0.5], [0.5, 0.5, 0.9])])
    for kind in ("event_kl", "bernoulli_kl"):
        group = cluster_models(p, np.ones(30), 3, kind, seed=1)
        assert len({tuple(group[a : a + 10]) for a in (0, 10, 20)}) == 3 and all(len(set(group[a : a + 10])) == 1 for a in (0, 10, 20))
        assert (costs.DIVERGENCES[kind](p[:5], p[5:10]) >= 0).all()


def test_piecewise_dp_is_no_worse_and_grouping_too():
    rng = np.random.default_rng(7)
    present = (rng.random((60, 6)) < np.repeat(rng.random((3, 6)), 20, axis=0)).astype(np.uint8)
    log = LocalLog(present, list("abcdef"))
    total = {(s, g): baselines.piecewise_summary(log, s, g).total for s in ("greedy", "dp") for g in ("greedy", "dp")}
    assert total["dp", "dp"] <= min(total.values()) + 1e-6
    for size, ones in [(20, rng.integers(0, 21, 6)) for _ in range(30)]:
        assert baselines.group_dp(size, ones, 3.0)[0] <= baselines.group_greedy(size, ones, 3.0)[0] + 1e-9


def test_all_four_combinations_beat_the_planted_noise():
    present, truth = workloads.planted_matrix(SynthSpec(4, 12, 40, 4, 20, 3))
    log = LocalLog(present, [f"e{j}" for j in range(12)])
    one = learn(log, random_machine(1, 12)).ledger()["objective"]
    for name, (family, start) in workloads.PRESETS.items():
        found = summarize(log, 6, family, start, 1, LearnOptions(max_rounds=30))
        assert found.ledger()["objective"] < one, name
        assert 1 <= found.n_states <= 6
    merged = merge_states(summarize(log, 8, seed=2), log)
    path = workloads._local_path(log, merged.machine)
    table = np.histogram2d(truth, path, [np.arange(5), np.arange(merged.n_states + 1)])[0]
    assert metrics.agreement(table)["ari"] > 0.6 and merged.n_states <= 6
    assert clustered_machine(log, 3, 12).k == 3


def test_agreement_measures():
    same = metrics.agreement(np.diag([5, 7]))
    assert same == {"ari": 1.0, "nmi": pytest.approx(1.0), "accuracy": 1.0}
    assert metrics.agreement(np.full((2, 2), 10))["ari"] == pytest.approx(-1 / 39, abs=0.05)


def test_generator_is_reproducible_for_any_partitioning(spark):
    from eventstates.sources.planted import planted_log

    spec = SynthSpec(3, 5, 12, 2, 10, 4)
    rows = [sorted(map(tuple, planted_log(spark, spec, parts).collect())) for parts in (1, 5)]
    assert rows[0] == rows[1] and len(rows[0]) == workloads.planted_matrix(spec)[0].sum()
    assert (planted_machine(spec).parent >= 0).sum(axis=1).max() <= 2


def test_sweep_runs_in_tasks(spark):
    rows = workloads.sweep(spark, workloads.grid("m", (6,), k=3, k_ini=3, d=2, n=12, mean_length=10), merge=True).collect()
    assert {r["algorithm"] for r in rows} == {"piecewise", *workloads.PRESETS} and all(r["total_bits"] > 0 for r in rows)


def test_tree_clusters_see_dependence_beyond_any_size(monkeypatch):
    rng = np.random.default_rng(11)
    present = (rng.random((3600, 450)) < 0.5).astype(np.uint8)  # 100 segments x 450^2 types: over 20 million pair counts
    same = rng.random((1800, 225)) < 0.95
    present[:1800, 1::2] = np.where(same, present[:1800, ::2], 1 - present[:1800, ::2])  # equal rates, but pairs in the first half only
    log = LocalLog(present, [f"e{j}" for j in range(450)])
    starts = np.arange(0, 3600, 36)
    cuts = Segments(np.zeros(100, np.int64), starts + 1, np.full(100, 36), np.add.reduceat(present, starts, axis=0, dtype=np.int64))
    monkeypatch.setattr("eventstates.operators.cluster.bottom_up_segments", lambda *a: cuts)
    machine = clustered_machine(log, 2, 100, "tree")
    pairs = [j for j in range(450) if machine.parent[0, j] == (j ^ 1)]
    assert machine.k == 2 and len(pairs) > 200
    follow = np.sort(machine.if_present[:, pairs].mean(axis=1))
    assert follow[0] < 0.6 and follow[1] > 0.85


def test_conditional_models_equal_whole_pair_counts(spark):
    rng = np.random.default_rng(12)
    present = rng.random((90, 5)) < 0.4
    present[0] = present[-1] = True
    rows = [(int(q), int(t), f"e{j}") for q in (0, 1) for t, j in np.argwhere(present[q * 30 :])]
    line = build_timeline(spark.createDataFrame(rows, "seq_id long, ts long, event string"), TimelineSpec(width=1, block_ticks=7))
    cuts = bottom_up_segments(line, 9)
    parent = np.array([-1, 0, 0, 1, 3])
    machine = fit_tree(segment_stats(line, cuts, np.arange(len(cuts)), len(cuts), True), np.tile(parent, (len(cuts), 1)))
    assert np.array_equal(conditional_models(line, cuts, parent), np.hstack([machine.if_absent, machine.if_present[:, 1:]]))


def test_registered_queries_learn_to_the_end():
    assert workloads.OPTIONS.max_rounds == LearnOptions().max_rounds == 50
    present, _ = workloads.planted_matrix(SynthSpec(4, 12, 40, 4, 20, 3))
    log = LocalLog(present, [f"e{j}" for j in range(12)])
    cut, whole = (summarize(log, 6, "tree", "random", 1, o) for o in (LearnOptions(max_rounds=2), workloads.OPTIONS))
    assert not cut.converged and cut.rounds == 2 and (whole.converged or whole.rounds == 50) and whole.rounds > 2


def test_piecewise_keeps_more_segments_than_any_quota():
    present = np.zeros((2 * 4100 * 12, 1), np.uint8)
    present.reshape(4100, 24)[:, 12:] = 1  # 8,200 stretches, alternately without and with the event
    cost = baselines.PiecewiseCost(len(present), 1, boundary=False, ordering=False, per_group=0.0)
    found = baselines.piecewise_summary(LocalLog(present, ["a"]), cost=cost)
    assert found.n_segments == 8200 and found.total == 0


def test_blocks_are_clustered_where_they_lie(spark):
    from tests.test_decode import timeline

    rng = np.random.default_rng(13)
    rates = np.array([[0.9, 0.1, 0.1, 0.5], [0.1, 0.9, 0.5, 0.1], [0.5, 0.5, 0.9, 0.9]])
    present = (rng.random((1800, 4)) < np.repeat(rates[rng.integers(0, 3, 30)], 60, axis=0)).astype(np.uint8)
    machines = []
    for parts, block in ((1, 400), (5, 400), (3, 1800)):
        line = timeline(spark, present, block, [0] * 1200 + [1] * 600)
        line.ticks = line.ticks.repartition(parts, "seq_id", "block").sortWithinPartitions("seq_id", "block", "t")
        cut = cluster.BlockCut(4, 1800, 60, None)
        kept, fetched = (cluster.Models(cluster.segment_models(line, cut), most) for most in (0, 1000))
        centres = cluster.distributed_centres(kept, 3, seed=1)
        assert kept.batches is None and fetched.batches is not None
        assert np.allclose(centres, cluster.distributed_centres(fetched, 3, seed=1))  # the same wherever the rounds run
        stats = cluster.grouped_stats(line, cut, centres, "event_kl", True)
        assert stats.n.sum() == 1800 and stats.starts.sum() == 2 and stats.moves.sum() == 1798 and (stats.ones.sum(axis=0) == present.sum(axis=0)).all()
        assert (np.diagonal(stats.both, axis1=1, axis2=2) == stats.ones).all()
        machines.append(clustered_machine(line, 3, 60, seed=1))
        tree = clustered_machine(line, 3, 60, "tree", seed=1)
        assert tree.k == 3 and (tree.parent == tree.parent[0]).all()
    assert machines[0].same(machines[1])  # whatever the partitions
    for machine in machines:
        order = [np.abs(machine.if_absent - r).max(axis=1).min() for r in rates]
        assert max(order) < 0.1
    same = timeline(spark, np.ones((50, 2), np.uint8), 20)
    assert clustered_machine(same, 3, 10).k == 1


def test_a_long_log_starts_from_clusters_in_blocks(spark):
    from eventstates.operators.timeline import Timeline

    ticks = spark.range(1_000_000).selectExpr("0L AS seq_id", "id div 50000 AS block", "id + 1 AS t", "CASE WHEN (id div 700) % 2 = 0 THEN array(0) ELSE array(1) END AS present")
    line = Timeline(ticks, ["a", "b"], TimelineSpec(block_ticks=50_000)).persist()
    machine = clustered_machine(line, 2)  # 20,000 segments by default, none of which comes to the driver
    assert machine.k == 2 and sorted(machine.if_absent.ravel().tolist()) == [0, 0, 1, 1]
    line.unpersist()


def test_matching_and_recovery_measures(spark):
    rng = np.random.default_rng(14)
    for _ in range(50):
        value = rng.integers(0, 9, rng.integers(1, 5, 2)).astype(float)
        n, m = value.shape
        wide = value if n <= m else value.T
        best = max(sum(wide[i, j] for i, j in enumerate(p)) for p in itertools.permutations(range(wide.shape[1]), wide.shape[0]))
        pairs = metrics.best_matching(value)
        assert sum(value[i, j] for i, j in pairs) == best and len({i for i, _ in pairs}) == len({j for _, j in pairs}) == min(n, m)
    truth = spark.createDataFrame([(0, 1), (0, 10), (0, 20), (0, 30)], "seq_id long, start_t long")
    found = spark.createDataFrame([(0, 1), (0, 11), (0, 25), (0, 30)], "seq_id long, start_t long")
    assert metrics.boundary_f1(found, truth, 1) == pytest.approx(2 / 3) and metrics.boundary_f1(found, truth, 0) == pytest.approx(1 / 3)
    machine = random_machine(3, 4, "tree", 2)
    order = np.array([2, 0, 1])
    turned = StateMachine(machine.init[order], machine.trans[np.ix_(order, order)], machine.parent[order], machine.if_present[order], machine.if_absent[order], "tree")
    assert metrics.machine_error(turned, machine) == 0 and costs.naive_map_bits(7, 4) == 14


def test_planted_rates_have_the_published_variance():
    spec = SynthSpec(k=1, m=1, n=1, d=0, mean_length=1, seed=1)
    machine = StateMachine.independent([1.0], [[1.0]], [[0.5]])
    means = [segment_presence(spec, machine, k, 0, 4000).mean() for k in range(600)]
    assert np.var(means) == pytest.approx(0.1 * 0.5, rel=0.2)
