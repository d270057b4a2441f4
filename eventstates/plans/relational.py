"""Queries over the given tables whose results SQL can repeat."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import costs
from ..operators import baselines, fit
from ..operators.baselines import pair_episodes
from ..operators.cluster import nearest, segment_bits, segment_dynamics, segment_stats
from ..operators.decode import Stats, decode, emission_bits, path_stats, path_to_segments
from ..operators.fit import fit_dynamics, fit_independent, fit_tree
from ..operators.metrics import contingency, state_durations
from ..operators.segment import Segments, heap_merge, merge_prices
from ..operators.timeline import LocalLog, Timeline, TimelineSpec, alphabet_frame, alphabet_of, build_timeline, count_ticks, pattern_dictionary, runs
from ..sources import logs
from . import oracle
from .learn import LearnOptions, LearnResult, learn
from .machine import StateMachine, hashed_machine, random_machine

HOURLY = TimelineSpec(width=oracle.HOUR)


def fixed_machine(k: int, m: int) -> StateMachine:
    """A machine without random numbers, for queries that SQL repeats."""
    j, s = np.arange(m)[None, :], np.arange(k)[:, None]
    trans = np.full((k, k), 0.1 / max(1, k - 1)) + np.eye(k) * (0.9 - 0.1 / max(1, k - 1)) if k > 1 else np.ones((1, 1))
    return StateMachine.independent(np.full(k, 1 / k), trans, (1 + (7 * j + 5 * s) % 9) / 10)


def hourly(spark: SparkSession, sf_dir: str) -> Timeline:
    return build_timeline(logs.event_log(spark, sf_dir), HOURLY)


def shown(present: Column | str) -> Column:
    return F.array_join(F.transform(present, lambda j: j.cast("string")), ",")


def listed(line: Timeline) -> DataFrame:
    return line.ticks.select("seq_id", "t", shown("present").alias("present"), F.size("present").cast("long").alias("n_types"))


def ticks_query(read, width: int, mode: str = "binned"):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return listed(build_timeline(read(spark, sf_dir), TimelineSpec(mode, width)))

    return query


def alphabet(spark: SparkSession, sf_dir: str) -> DataFrame:
    return alphabet_frame(spark, alphabet_of(logs.event_log(spark, sf_dir)))


def patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pattern_dictionary(hourly(spark, sf_dir).ticks).select(shown("present").alias("present"), "n_ticks")


def runs_hour(spark: SparkSession, sf_dir: str) -> DataFrame:
    return runs(hourly(spark, sf_dir).ticks).select("start_t", "len", shown("present").alias("present"))


def day_segments(spark: SparkSession, sf_dir: str, pairs: bool = False) -> tuple[Timeline, Segments, Stats]:
    """The hourly log cut into days of 24 ticks, and the counts of each day as a state of its own."""
    line = hourly(spark, sf_dir).persist()
    ticks = count_ticks(line)
    start = np.arange(1, ticks + 1, 24)
    cuts = Segments(np.zeros(len(start), np.int64), start, np.diff(np.r_[start, ticks + 1]), np.zeros((len(start), line.m), np.int64))
    stats = segment_stats(line, cuts, np.arange(len(start)), len(start), pairs)
    return line, replace(cuts, ones=stats.ones), stats


def fit_by_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    line, cuts, stats = day_segments(spark, sf_dir)
    p = fit_independent(stats).if_absent
    rows = [(d, j, int(stats.ones[d, j]), round(float(p[d, j]), 9)) for d in range(len(cuts)) for j in range(line.m)]
    return spark.createDataFrame(rows, "day long, event_idx int, n_present long, p double")


def bits_by_day(family: str):
    """Likelihood of each day's ticks, in bits, under a model of its own: independent, or a chain of dependent types."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        line, cuts, stats = day_segments(spark, sf_dir, family == "tree")
        machine = fit_independent(stats) if family == "independent" else fit_tree(stats, np.tile(np.arange(line.m) - 1, (len(cuts), 1)))
        bits = segment_bits(line, cuts, np.arange(len(cuts)), machine)
        return spark.createDataFrame([(d, round(float(x), 6) + 0.0) for d, x in enumerate(bits)], "day long, bits double")

    return query


def penalties(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, cuts, _ = day_segments(spark, sf_dir)
    return spark.createDataFrame([(d, round(float(x), 6) + 0.0) for d, x in enumerate(merge_prices(cuts.size, cuts.ones))], "day long, penalty double")


def bottom_up_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Days merged to five segments, the cheapest neighbours first."""
    left = heap_merge(day_segments(spark, sf_dir)[1], 5)
    return spark.createDataFrame([(int(a), int(n)) for a, n in zip(left.start, left.size)], "start_t long, len long")


def divergences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Divergences between the models of all days: thirty of them."""
    p = fit_independent(day_segments(spark, sf_dir)[2]).if_absent
    rows = []
    for d in range(len(p) - 1):
        both = [costs.DIVERGENCES[kind](p[d + 1 :], p[d]) for kind in ("event_kl", "bernoulli_kl")]
        rows += [(d, d + 1 + k, *(round(float(x), 6) + 0.0 for x in found)) for k, found in enumerate(zip(*both))]
    return spark.createDataFrame(rows, "day long, other long, event_kl double, bernoulli_kl double")


def observation_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Micro-bits of each distinct observation under each state of the fixed machine."""
    line = hourly(spark, sf_dir)
    return emission_bits(pattern_dictionary(line.ticks), fixed_machine(3, line.m)).select(shown("present").alias("present"), "state", "micro_bits")


def fixed_trees(k: int) -> StateMachine:
    """States over five types that share a tree: root 2, 0 and 1 under it, 3 and 4 under 0."""
    parent, j, s = np.tile([2, 2, -1, 0, 0], (k, 1)), np.arange(5)[None, :], np.arange(k)[:, None]
    absent, present = (1 + (3 * j + 4 * s) % 8) / 10, (1 + (5 * j + 2 * s + 3) % 8) / 10
    base = fixed_machine(k, 5)
    return StateMachine(base.init, base.trans, parent, np.where(parent < 0, absent, present), absent, "tree")


def tree_factorisation(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = hourly(spark, sf_dir)
    return emission_bits(pattern_dictionary(line.ticks), fixed_trees(2)).select(shown("present").alias("present"), "state", "micro_bits")


def whole_counts(spark: SparkSession, sf_dir: str) -> tuple[int, np.ndarray, np.ndarray]:
    """Ticks, ticks with each type and ticks with each pair of types, of the hourly log as one state."""
    line = hourly(spark, sf_dir).persist()
    stats = path_stats(line, random_machine(1, line.m), True)
    return int(stats.n[0]), stats.ones[0], stats.both[0]


def _pairs(m: int) -> list[tuple[int, int]]:
    return [(l, j) for l in range(m) for j in range(m) if l != j]


def pair_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    n, ones, both = whole_counts(spark, sf_dir)
    cells = [(l, j, int(both[l, j]), int(ones[l] - both[l, j]), int(ones[j] - both[l, j]), int(n - ones[l] - ones[j] + both[l, j])) for l, j in _pairs(len(ones))]
    return spark.createDataFrame(cells, "parent int, child int, n11 long, n10 long, n01 long, n00 long")


def conditionals(spark: SparkSession, sf_dir: str) -> DataFrame:
    n, ones, both = whole_counts(spark, sf_dir)
    present, absent = fit.pair_conditionals(n, ones, both)
    rows = [(l, j, round(float(present[l, j]), 9), round(float(absent[l, j]), 9)) for l, j in _pairs(len(ones))]
    return spark.createDataFrame(rows, "parent int, child int, p_if_present double, p_if_absent double")


def tree_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    root, edge = fit.tree_weights(*whole_counts(spark, sf_dir))
    rows = [(l, j, round(float(edge[l, j]), 6) + 0.0) for l, j in _pairs(len(root))] + [(-1, j, round(float(w), 6) + 0.0) for j, w in enumerate(root)]
    return spark.createDataFrame(rows, "parent int, child int, log2w double")


def mutual_information(spark: SparkSession, sf_dir: str) -> DataFrame:
    root, edge = fit.tree_weights(*whole_counts(spark, sf_dir))
    rows = [(l, j, round(float(edge[l, j] - root[j]), 6) + 0.0) for l, j in _pairs(len(root)) if l < j]
    return spark.createDataFrame(rows, "parent int, child int, bits double")


def best_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parents in the best tree of the hourly log, seen from type 0, and the weight of the tree."""
    root, edge = fit.tree_weights(*whole_counts(spark, sf_dir))
    parent = fit.update_tree_exact(root, edge)
    weight = round(fit.tree_weight(parent, root, edge), 4)
    return spark.createDataFrame([(j, int(l), weight) for j, l in enumerate(parent)], "child int, parent int, log2_weight double")


def hashed_start(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rates of a random start that any engine can draw, for the types of the hourly log, beside the ticks that have each type."""
    ones = whole_counts(spark, sf_dir)[1]
    p = hashed_machine(3, len(ones), 11).if_absent
    rows = [(s, j, round(float(p[s, j]), 9), int(ones[j])) for s in range(3) for j in range(len(ones))]
    return spark.createDataFrame(rows, "state int, event_idx int, p double, n_present long")


def decoded(spark: SparkSession, sf_dir: str, k: int = 3, block_ticks: int = 100_000) -> tuple[Timeline, StateMachine, DataFrame]:
    line = build_timeline(logs.event_log(spark, sf_dir), TimelineSpec(width=oracle.HOUR, block_ticks=block_ticks)).persist()
    machine = fixed_machine(k, line.m)
    return line, machine, decode(line, machine)


def decode_query(k: int, block_ticks: int):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return decoded(spark, sf_dir, k, block_ticks)[2].select("t", "state")

    return query


def segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    return path_to_segments(decoded(spark, sf_dir)[2]).select("seg_no", "start_t", "end_t", "len", "state")


def durations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return state_durations(path_to_segments(decoded(spark, sf_dir)[2]))


def transitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Moves between states, inside blocks by a window and across block edges by a join of the edge rows."""
    path = decoded(spark, sf_dir)[2]
    step = Window.partitionBy("seq_id", "block").orderBy("t")
    inside = path.select(F.lag("state").over(step).alias("i"), F.col("state").alias("j")).filter("i is not null")
    ends = path.groupBy("seq_id", "block").agg(F.min_by("state", "t").alias("first"), F.max_by("state", "t").alias("last"))
    across = ends.select("seq_id", (F.col("block") + 1).alias("block"), F.col("last").alias("i")).join(ends.select("seq_id", "block", F.col("first").alias("j")), ["seq_id", "block"])
    return inside.unionByName(across.select("i", "j")).groupBy("i", "j").agg(F.count("*").alias("n"))


def dynamics_query(mode: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        line, machine, _ = decoded(spark, sf_dir)
        stats = path_stats(line, machine)
        init, trans = fit_dynamics(stats, mode)
        rows = [(int(i), int(j), round(float(trans[i, j]), 9)) for i, j in zip(*np.nonzero(stats.moves))]
        rows += [(-1, int(s), round(float(p), 9)) for s, p in enumerate(init) if p > 0]
        return spark.createDataFrame(rows, "i int, j int, p double")

    return query


def fitted(spark: SparkSession, sf_dir: str) -> tuple[Timeline, LearnResult, np.ndarray]:
    line, machine, _ = decoded(spark, sf_dir)
    stats = path_stats(line, machine)
    used = np.flatnonzero(stats.n > 0)
    stats = stats.only(stats.n > 0)
    return line, LearnResult(fit_independent(stats), stats), used


def ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    bits = fitted(spark, sf_dir)[1].ledger()
    return spark.createDataFrame([(c, round(bits[c], 6) + 0.0) for c in ("events", "switches", "stays", "model", "dynamics")], "component string, bits double")


def ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    result = fitted(spark, sf_dir)[1]
    return spark.createDataFrame([(round(result.ratio(), 9), result.stats.ticks, result.n_states)], "ratio double, ticks long, states long")


def identity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ledger against the log-probability summed tick by tick: two ways to the same number."""
    line, result, used = fitted(spark, sf_dir)
    machine, path = result.machine, decoded(spark, sf_dir)[2]
    number = {int(s): k for k, s in enumerate(used)}
    terms = [(int(s), [float(x) for x in machine.if_absent[number[int(s)]]]) for s in used]
    models = F.broadcast(spark.createDataFrame(terms, "state int, p array<double>"))
    one = lambda p: F.when(p > 0, -F.log2(p)).otherwise(0.0)  # noqa: E731  a term with p = 0 belongs to a count of 0
    cost = F.aggregate(
        F.sequence(F.lit(0), F.lit(line.m - 1)), F.lit(0.0), lambda total, j: total + F.when(F.array_contains("present", j), one(F.get("p", j))).otherwise(one(1 - F.get("p", j)))
    )
    events = path.join(line.ticks, ["seq_id", "block", "t"]).join(models, "state").agg(F.sum(cost)).first()[0]
    steps = [(int(used[i]), int(used[j]), float(machine.trans[i, j])) for i, j in zip(*np.nonzero(result.stats.moves))]
    moves = transitions(spark, sf_dir).join(F.broadcast(spark.createDataFrame(steps, "i int, j int, p double")), ["i", "j"]).agg(F.sum(-F.col("n") * F.log2("p"))).first()[0]
    first = path.filter("t = 1").first()["state"]
    start = -float(np.log2(machine.init[number[first]]))
    return spark.createDataFrame([(round(result.ledger()["objective"], 4), round(events + (moves or 0.0) + start, 4))], "bits double, minus_log2p double")


def _state_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    line, result, used = fitted(spark, sf_dir)
    rows = [(int(used[s]), j, int(result.stats.n[s]), int(result.stats.ones[s, j])) for s in range(result.n_states) for j in range(line.m)]
    return spark.createDataFrame(rows, "state int, event_idx int, n_ticks long, n_present long")


def start_machine(m: int) -> StateMachine:
    """Two states that share ticks evenly at the start, so that both live on."""
    j = np.arange(m)
    return StateMachine.independent([0.5, 0.5], [[0.7, 0.3], [0.3, 0.7]], np.stack([0.3 + 0.6 * (j % 2), 0.9 - 0.6 * (j % 2)]))


def learn_three_rounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = build_timeline(logs.event_log(spark, sf_dir), HOURLY).persist()
    found = learn(line, start_machine(line.m), LearnOptions(max_rounds=3, tol_bits=-1.0))
    rows = [(int(found.numbers[s]), j, int(found.stats.n[s]), int(found.stats.ones[s, j])) for s in range(found.n_states) for j in range(line.m)]
    return spark.createDataFrame(rows, "state int, event_idx int, n_ticks long, n_present long")


def profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _state_rows(spark, sf_dir).select("state", "event_idx", "n_ticks", F.round(F.col("n_present") / F.col("n_ticks"), 9).alias("p"))


def topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    place = F.row_number().over(Window.partitionBy("state").orderBy(F.desc("n_present"), "event_idx"))
    return _state_rows(spark, sf_dir).select("state", "event_idx", "n_present", place.alias("place")).filter("place <= 2")


def rollup_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    bits = costs.count_bits_column(F.col("n_present"), F.col("n_ticks"))
    rows = _state_rows(spark, sf_dir).rollup("state", "event_idx").agg((F.round(F.sum(bits), 6) + 0.0).alias("bits"))
    return rows.select(F.coalesce("state", F.lit(-1)).alias("state"), F.coalesce("event_idx", F.lit(-1)).alias("event_idx"), "bits")


def state_of_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The state in force at each raw event: a range join of ticks and segments, equal on a bucket of ticks."""
    line, _, path = decoded(spark, sf_dir)
    first = line.ticks.agg(F.min("bin")).first()[0]
    width = 64
    spans = path_to_segments(path).select("start_t", "end_t", "state")
    spans = spans.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("start_t") / width), F.floor(F.col("end_t") / width))))
    raw = logs.table(spark, sf_dir, "events").select("event_id", "ts")
    at = F.floor(F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), F.col("ts")) / oracle.HOUR) - F.lit(first) + 1
    raw = raw.select("event_id", at.alias("t")).withColumn("bucket", F.floor(F.col("t") / width))
    return raw.join(spans, "bucket").filter(F.col("t").between(F.col("start_t"), F.col("end_t"))).select("event_id", "state")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = logs.table(spark, sf_dir, "events").groupBy(F.window("ts", "1 hour", "10 minutes").alias("w")).agg(F.count("*").alias("n"))
    start = F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), F.col("w.start"))
    return rows.select(start.alias("start_us"), "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = logs.event_log(spark, sf_dir, per_user=True).withColumn("ts", F.col("ts").cast("timestamp"))
    found = rows.groupBy("seq_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n_events"))
    return found.select("seq_id", F.unix_micros("w.start").alias("start_us"), "n_events")


def unknown(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = logs.event_log(spark, sf_dir)
    return logs.unknown_symbols(events, alphabet_of(events)[:3])


def set_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = hourly(spark, sf_dir)
    bins = lambda j: line.ticks.filter(F.array_contains("present", j)).select("bin")
    a, b = bins(0), bins(line.m - 1)
    parts = {"both": a.intersect(b), "first_only": a.subtract(b), "either": a.union(b).distinct()}
    out = [df.agg(F.count("*").alias("n")).select(F.lit(name).alias("part"), "n") for name, df in parts.items()]
    return out[0].union(out[1]).union(out[2])


def unit(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = hourly(spark, sf_dir)
    n = line.ticks.count()
    return spark.createDataFrame([(n, round(costs.unit_cost(n, line.m), 6), round(costs.unit_cost(n, line.m, True), 6))], "ticks long, bits double, taxed_bits double")


def episodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = build_timeline(logs.event_log(spark, sf_dir), TimelineSpec("compact", oracle.SECOND))
    return pair_episodes(line.ticks.select("seq_id", "t", F.explode("present").alias("event")), 5)


SEED_DAYS = (0, 10, 20)


def assigned_days(spark: SparkSession, sf_dir: str, pairs: bool = False) -> tuple[Timeline, Segments, Stats, np.ndarray]:
    """Days, and the nearest of three seed days to each; ties to the first seed."""
    line, cuts, stats = day_segments(spark, sf_dir, pairs)
    p = fit_independent(stats).if_absent
    return line, cuts, stats, nearest(p, p[list(SEED_DAYS)])[0]


def cluster_assign(spark: SparkSession, sf_dir: str) -> DataFrame:
    group = assigned_days(spark, sf_dir)[3]
    return spark.createDataFrame([(d, SEED_DAYS[g]) for d, g in enumerate(group)], "day long, cluster long")


def pooled_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Occurrence probabilities pooled over the ticks of each cluster that has any: the event models of a clustered start."""
    line, cuts, _, group = assigned_days(spark, sf_dir)
    p = fit_independent(segment_stats(line, cuts, group, len(SEED_DAYS), False)).if_absent
    rows = [(SEED_DAYS[g], j, round(float(p[g, j]), 9)) for g in np.unique(group) for j in range(line.m)]
    return spark.createDataFrame(rows, "cluster long, event_idx int, p double")


def cluster_dynamics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transitions of a clustered start, counted over ticks and over segments."""
    line, cuts, _, group = assigned_days(spark, sf_dir)
    k = len(SEED_DAYS)
    ticks = fit_dynamics(segment_stats(line, cuts, group, k, False))[1]
    segments = segment_dynamics(cuts, group, k)[1]
    left = np.isin(np.arange(k), group[:-1])  # a cluster that no segment leaves has no row here
    rows = [("per_tick", SEED_DAYS[i], SEED_DAYS[j], round(float(ticks[i, j]), 9)) for i, j in zip(*np.nonzero(ticks))]
    rows += [("per_segment", SEED_DAYS[i], SEED_DAYS[j], round(float(segments[i, j]), 9)) for i, j in zip(*np.nonzero(segments)) if left[i]]
    return spark.createDataFrame(rows, "counted string, i long, j long, p double")


def interval_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Model and data bits of each day under three coders: a model of its own, shared models, shared models with dependence.

    A shared model is paid for where it is used first; after that only its name is.
    """
    line, cuts, stats, group = assigned_days(spark, sf_dir, True)
    k, days = len(SEED_DAYS), np.arange(len(cuts))
    pooled = segment_stats(line, cuts, group, k, True)
    coders = {
        "local": (fit_independent(stats), days),
        "shared_independent": (fit_independent(pooled), group),
        "shared_tree": (fit_tree(pooled, np.tile(np.arange(line.m) - 1, (k, 1))), group),
    }
    rows = []
    for name, (machine, own) in coders.items():
        first = np.unique(own, return_index=True)[1]
        for d, bits in enumerate(segment_bits(line, cuts, own, machine)):
            model = costs.model_bits(1, line.m, machine.family) if d in first else costs.naive_map_bits(1, k)
            rows.append((d, name, round(model, 6), round(float(bits), 6) + 0.0))
    return spark.createDataFrame(rows, "interval long, coder string, model_bits double, data_bits double")


def daily_log(spark: SparkSession, sf_dir: str) -> LocalLog:
    """Days of the event log as ticks: which types came more often than on the middle day. One row per day."""
    ones = day_segments(spark, sf_dir)[1].ones
    return LocalLog((ones > np.median(ones, axis=0)).astype(np.uint8), [f"e{j}" for j in range(ones.shape[1])])


def piecewise_dp_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits of the best cuts of the daily log at a price without groups."""
    log = daily_log(spark, sf_dir)
    n = len(log.present)
    found = baselines.piecewise_summary(log, "dp", cost=baselines.PiecewiseCost(n, log.m, ordering=False, per_group=0.0))
    return spark.createDataFrame([(n, round(found.total, 4))], "ticks long, bits double")


def piecewise_group_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits of the best groups of types over the whole hourly log as one segment."""
    n, ones, _ = whole_counts(spark, sf_dir)
    price = baselines.PiecewiseCost(n, len(ones))
    return spark.createDataFrame([(n, round(baselines.group_dp(n, ones, price.group_bits)[0], 4))], "ticks long, bits double")


def root_gains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each type would gain as the new root of a chain 0 -> 1 -> 2 ...: the election of the greedy tree update."""
    root, edge = fit.tree_weights(*whole_counts(spark, sf_dir))
    others, gain = fit.root_gains(np.arange(len(root)) - 1, np.round(root, 6), np.round(edge, 6))
    return spark.createDataFrame([(int(j), round(float(g), 4) + 0.0) for j, g in zip(others, gain)], "candidate int, gain double")


def replay(spark: SparkSession, sf_dir: str) -> tuple[Timeline, DataFrame]:
    """A planted log drawn from the ids of events by arithmetic that SQL can repeat, and its planted states (seq_id, t, truth)."""
    machine = fixed_machine(3, 8)
    ids = logs.table(spark, sf_dir, "events").select(F.pmod(F.col("event_id"), F.lit(oracle.PRIME)).alias("e")).distinct()
    mixed = lambda x, f: F.pmod(x * F.lit(f).cast("long"), F.lit(oracle.PRIME))
    planted = ids.withColumn("truth", F.pmod(mixed(mixed(F.floor(F.col("e") / oracle.STRETCH) + 1, 48271), 69621), F.lit(3)))
    limits = F.array(*[F.array(*[F.lit(int(x)) for x in row]) for row in np.rint(machine.if_absent * 1000)])
    drawn = planted.withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(7))))
    dice = F.pmod(mixed(mixed(F.col("e") * 8 + F.col("j") + 1, 48271), 69621), F.lit(1000))
    hit = drawn.filter(dice < F.get(F.get(limits, F.col("truth").cast("int")), F.col("j")))
    events = hit.select(F.lit(0).cast("long").alias("seq_id"), F.col("e").alias("ts"), F.concat(F.lit("e"), F.col("j").cast("string")).alias("event"))
    line = build_timeline(events, TimelineSpec(width=1), [f"e{j}" for j in range(8)], once=True)
    return line, line.ticks.select("seq_id", "t", F.col("bin").alias("e")).join(planted, "e").select("seq_id", "t", "truth")


def planted_replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planted states against those decoded with the planted machine."""
    line, truth = replay(spark, sf_dir)
    return contingency(decode(line, fixed_machine(3, 8)), truth)


def decode_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best path of the text timeline under a fixed machine of four states over 56 stop words."""
    line = build_timeline(logs.text_log(spark, sf_dir), TimelineSpec(width=1), logs.stop_words()).persist()
    return decode(line, fixed_machine(4, line.m)).select("t", "state")


def cube_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _state_rows(spark, sf_dir).cube("state", "event_idx").agg(F.sum("n_present").alias("n"), F.grouping_id().cast("int").alias("level"))
    return rows.select(F.coalesce("state", F.lit(-1)).alias("state"), F.coalesce("event_idx", F.lit(-1)).alias("event_idx"), "n", "level")


def grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by type, by hour of the day, and in all."""
    rows = logs.table(spark, sf_dir, "events").select("event_type", F.hour("ts").alias("h"))
    return spark.sql("SELECT coalesce(event_type, '') AS event, coalesce(h, -1) AS h, count(*) AS n FROM {rows} GROUP BY GROUPING SETS ((event_type), (h), ())", rows=rows)


def type_hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(h, t0 ... t4): events of each type by hour of the day, types as columns. The type joins by a shuffled hash table."""
    events = logs.event_log(spark, sf_dir)
    types = alphabet_frame(spark, alphabet_of(events))
    named = events.join(types.hint("shuffle_hash"), "event").select(F.hour("ts").alias("h"), F.concat(F.lit("t"), F.col("event_idx").cast("string")).alias("type"))
    return named.groupBy("h").pivot("type", [f"t{j}" for j in range(5)]).count().na.fill(0)


def unpivoted_hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return type_hours(spark, sf_dir).unpivot("h", [f"t{j}" for j in range(5)], "type", "n")


def value_quantiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Statistics of event values by type, exact ones."""
    rows = logs.table(spark, sf_dir, "events").groupBy(F.col("event_type").alias("event"))
    out = rows.agg(F.percentile("value", F.lit(0.5)).alias("median"), F.count_distinct("user_id").alias("users"), F.stddev_samp("value").alias("spread"), F.max_by("event_id", F.struct("value", "event_id")).alias("top"))
    return out.select("event", F.round("median", 6).alias("median"), "users", F.round("spread", 6).alias("spread"), "top")


def approximate_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same by sketches, for logs where exact distinct counts and quantiles cost too much."""
    rows = logs.table(spark, sf_dir, "events").groupBy(F.col("event_type").alias("event"))
    return rows.agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.percentile_approx("value", 0.5, 10_000).alias("median"))


def text_ticks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return listed(build_timeline(logs.text_log(spark, sf_dir), TimelineSpec(width=1), logs.stop_words())).drop("seq_id")


def half_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contingency of decoded states and a given labelling of ticks, here the half of the day."""
    path = decoded(spark, sf_dir)[2]
    truth = path.select("seq_id", "t", F.floor(F.pmod(F.col("t") - 1, F.lit(24)) / 12).alias("truth"))
    return contingency(path, truth)


def queries() -> dict:
    event, hour, day, minute = logs.event_log, oracle.HOUR, oracle.DAY, 60 * oracle.SECOND
    return {
        "ticks_compact_second": ticks_query(event, oracle.SECOND, "compact"),
        "ticks_minute": ticks_query(event, minute),
        "ticks_ten_minutes": ticks_query(event, 10 * minute),
        "ticks_hour": ticks_query(event, hour),
        "ticks_orders_day": ticks_query(lambda s, d: logs.order_log(s, d, "priority"), day),
        "ticks_brand_day": ticks_query(logs.shipment_log, day),
        "ticks_nation_day": ticks_query(logs.nation_log, day),
        "ticks_conversation": ticks_query(logs.conversation_log, 1, "compact"),
        "alphabet": alphabet,
        "pattern_dictionary": patterns,
        "runs_hour": runs_hour,
        "fit_independent_by_day": fit_by_day,
        "event_bits_by_day": bits_by_day("independent"),
        "tree_bits_by_day": bits_by_day("tree"),
        "bottom_up_to_n": bottom_up_days,
        "tree_exact": best_tree,
        "tree_factorisation": tree_factorisation,
        "random_start_hashed": hashed_start,
        "cluster_dynamics": cluster_dynamics,
        "interval_ledger": interval_ledger,
        "piecewise_dp_cost": piecewise_dp_cost,
        "piecewise_group_cost": piecewise_group_cost,
        "planted_replay": planted_replay,
        "decode_text_four_state": decode_text,
        "cube_counts": cube_counts,
        "grouping_sets": grouping_sets,
        "type_hours": type_hours,
        "unpivoted_hours": unpivoted_hours,
        "value_quantiles": value_quantiles,
        "approximate_counts": approximate_counts,
        "merge_penalties": penalties,
        "model_divergences": divergences,
        "observation_bits": observation_bits,
        "pair_statistics": pair_statistics,
        "conditional_probabilities": conditionals,
        "tree_weights": tree_weights,
        "mutual_information": mutual_information,
        "decode_fixed_two_state": decode_query(2, 100_000),
        "decode_fixed_three_state": decode_query(3, 100_000),
        "decode_in_blocks": decode_query(3, 97),
        "segments_fixed": segments,
        "state_durations": durations,
        "transition_counts": transitions,
        "dynamics_occupancy": dynamics_query("occupancy"),
        "dynamics_exact": dynamics_query("exact"),
        "cost_ledger": ledger,
        "compression_ratio": ratio,
        "cost_identity": identity,
        "learn_independent_r3": learn_three_rounds,
        "state_profile": profile,
        "topk_events_per_state": topk,
        "rollup_bits": rollup_bits,
        "asof_state_of_event": state_of_events,
        "sliding_windows": sliding,
        "session_bursts": sessions,
        "unknown_symbols": unknown,
        "set_ops_timeline": set_ops,
        "unit_cost": unit,
        "pair_episodes": episodes,
        "cluster_assign_once": cluster_assign,
        "pooled_clusters": pooled_clusters,
        "tree_root_gains": root_gains,
        "ticks_text_lines": text_ticks,
        "state_agreement": half_days,
    }


def oracle_sql() -> dict[str, str]:
    two, three = fixed_machine(2, 5), fixed_machine(3, 5)  # the events table has five types
    hour, day, minute = oracle.HOUR, oracle.DAY, 60 * oracle.SECOND
    after = lambda tail: oracle.after_decode(three, tail)
    return {
        "ticks_compact_second": oracle.ticks_sql("events", oracle.SECOND, "compact"),
        "ticks_minute": oracle.ticks_sql("events", minute),
        "ticks_ten_minutes": oracle.ticks_sql("events", 10 * minute),
        "ticks_hour": oracle.ticks_sql("events", hour),
        "ticks_orders_day": oracle.ticks_sql("orders", day),
        "ticks_brand_day": oracle.ticks_sql("brands", day),
        "ticks_nation_day": oracle.ticks_sql("nations", day),
        "ticks_conversation": oracle.ticks_sql("conversations", 1, "compact"),
        "alphabet": oracle.ALPHABET,
        "pattern_dictionary": oracle.PATTERNS,
        "runs_hour": oracle.RUNS,
        "fit_independent_by_day": oracle.FIT_DAYS,
        "event_bits_by_day": oracle.BITS_DAYS,
        "tree_bits_by_day": oracle.TREE_BITS_DAYS,
        "bottom_up_to_n": oracle.bottom_up_sql(30, 5, 5),
        "tree_exact": oracle.best_tree_sql(),
        "tree_factorisation": oracle.forest_sql(fixed_trees(2)),
        "random_start_hashed": oracle.hashed_sql(3, 11),
        "cluster_dynamics": oracle.assign_sql(SEED_DAYS) + oracle.CLUSTER_DYNAMICS_TAIL,
        "interval_ledger": oracle.assign_sql(SEED_DAYS) + oracle.interval_tail(len(SEED_DAYS)),
        "piecewise_dp_cost": oracle.piecewise_dp_sql(31),
        "piecewise_group_cost": oracle.PIECEWISE_GROUPS,
        "planted_replay": oracle.replay_sql(fixed_machine(3, 8)),
        "decode_text_four_state": oracle.decode_text_sql(fixed_machine(4, len(logs.stop_words())), logs.stop_words()),
        "cube_counts": after(oracle.CUBE_TAIL),
        "grouping_sets": oracle.GROUPING_SETS,
        "type_hours": oracle.TYPE_HOURS,
        "unpivoted_hours": oracle.UNPIVOTED_HOURS,
        "value_quantiles": oracle.VALUE_QUANTILES,
        "merge_penalties": oracle.PENALTIES,
        "model_divergences": oracle.DIVERGENCES,
        "observation_bits": oracle.observation_sql(three),
        "pair_statistics": oracle.PAIR_STATISTICS,
        "conditional_probabilities": oracle.CONDITIONALS,
        "tree_weights": oracle.TREE_WEIGHTS,
        "mutual_information": oracle.MUTUAL,
        "decode_fixed_two_state": oracle.decode_sql(two),
        "decode_fixed_three_state": oracle.decode_sql(three),
        "decode_in_blocks": oracle.decode_sql(three),
        "segments_fixed": after(oracle.SEGMENTS_TAIL),
        "state_durations": after(oracle.DURATIONS_TAIL),
        "transition_counts": after(oracle.TRANSITIONS_TAIL),
        "dynamics_occupancy": after(oracle.OCCUPANCY_TAIL),
        "dynamics_exact": after(oracle.EXACT_TAIL),
        "cost_ledger": after(oracle.LEDGER_TAIL),
        "compression_ratio": after(oracle.RATIO_TAIL),
        "cost_identity": after(oracle.IDENTITY_TAIL),
        "learn_independent_r3": oracle.learn_sql(start_machine(5), 3),
        "state_profile": after(oracle.PROFILE_TAIL),
        "topk_events_per_state": after(oracle.TOPK_TAIL),
        "rollup_bits": after(oracle.ROLLUP_TAIL),
        "asof_state_of_event": after(oracle.AS_OF_TAIL),
        "sliding_windows": oracle.SLIDING,
        "session_bursts": oracle.SESSIONS,
        "unknown_symbols": oracle.UNKNOWN,
        "set_ops_timeline": oracle.SET_OPS,
        "unit_cost": oracle.UNIT,
        "pair_episodes": oracle.EPISODES,
        "cluster_assign_once": oracle.assign_sql(SEED_DAYS) + oracle.ASSIGN_TAIL,
        "pooled_clusters": oracle.assign_sql(SEED_DAYS) + oracle.POOLED_TAIL,
        "tree_root_gains": oracle.ROOT_GAINS,
        "ticks_text_lines": oracle.text_sql(logs.stop_words()),
        "state_agreement": after(oracle.HALF_DAYS_TAIL),
    }
