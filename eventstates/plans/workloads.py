"""The experiment workloads: sweeps over planted logs, the four timelines of the event log, text and other carriers."""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import costs
from ..operators import baselines, metrics
from ..operators.cluster import clustered_machine
from ..operators.decode import Decoder, decode, each_alone, path_to_segments
from ..operators.fit import tree_weight, tree_weights, update_tree_exact, update_tree_greedy
from ..operators.segment import bottom_up_segments
from ..operators.timeline import LocalLog, Timeline, TimelineSpec, alphabet_frame, bin_of, build_timeline, to_local, whole_timeline
from ..sources import logs
from ..sources.planted import SynthSpec, planted_log, planted_on, planted_machine, planted_segments, planted_truth, segment_presence
from ..streaming import ticks as streams
from . import oracle, relational
from .learn import PRESETS, LearnOptions, LearnResult, learn, merge_states, summarize
from .machine import StateMachine, expected_dwell, predict_next, random_machine

MINUTE = 60 * oracle.SECOND
OPTIONS = LearnOptions(tol_bits=0.01)

# -- sweeps over planted logs: every cell of the grid is one row, learned by one task

GRID = "algorithm string, k int, k_ini int, m int, d int, n int, mean_length int, seed int, jitter string"
FOUND = GRID + ", ticks long, total_bits double, ratio double, states int, merged_states int, rounds int, converged boolean, start_seconds double, seconds_per_round double, ari double"
SEEDS = (0, 1, 2)


def planted_matrix(spec: SynthSpec) -> tuple[np.ndarray, np.ndarray]:
    """Observations and planted states of a whole log."""
    machine, (states, _, sizes) = planted_machine(spec), planted_segments(spec)
    parts = [segment_presence(spec, machine, k, int(s), int(n)) for k, (s, n) in enumerate(zip(states, sizes))]
    return np.concatenate(parts).astype(np.uint8), np.repeat(states, sizes)


def run_cell(cell: dict, merge: bool = False) -> dict:
    """Learn from one planted log with one algorithm and measure the outcome."""
    spec = SynthSpec(cell["k"], cell["m"], cell["n"], cell["d"], cell["mean_length"], cell["seed"], jitter=cell["jitter"])
    present, truth = planted_matrix(spec)
    log = LocalLog(present, [f"e{j}" for j in range(spec.m)])
    began = time.perf_counter()
    out = dict(cell, ticks=len(present), merged_states=None, ari=None, start_seconds=0.0)
    if cell["algorithm"] == "piecewise":  # no start and one round: cuts and groups in a single pass of merges
        found = baselines.piecewise_summary(log)
        return out | _measured(found.total, log, found.n_segments, 1, True, time.perf_counter() - began)
    family, start = PRESETS[cell["algorithm"]]
    result = summarize(log, cell["k_ini"], family, start, cell["seed"] + 100, OPTIONS)
    out["start_seconds"] = time.perf_counter() - began - sum(result.seconds)
    path = _local_path(log, result.machine)
    out["ari"] = metrics.agreement(np.histogram2d(truth, path, [np.arange(spec.k + 1), np.arange(result.n_states + 1)])[0])["ari"]
    if merge:
        out["merged_states"] = merge_states(result, log, OPTIONS).n_states
    return out | _measured(result.ledger()["total"], log, result.n_states, result.rounds, result.converged, float(np.mean(result.seconds)))


def _measured(total: float, log: LocalLog, states: int, rounds: int, converged: bool, seconds: float) -> dict:
    ratio = costs.compression_ratio(total, len(log.present), log.m)
    return {"total_bits": total, "ratio": ratio, "states": states, "rounds": rounds, "converged": converged, "seconds_per_round": seconds}


def _local_path(log: LocalLog, machine: StateMachine) -> np.ndarray:
    decoder = Decoder(machine)
    score, back = decoder.forward(log.present, None)
    return decoder.path(back, int(score.argmin()))[0]


def sweep(spark: SparkSession, cells: list[dict], merge: bool = False) -> DataFrame:
    names = [x.split()[0] for x in FOUND.split(", ")]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for cell in frame.to_dict("records"):
                yield pd.DataFrame([run_cell(cell, merge)])[names]

    grid = spark.createDataFrame([tuple(c[x.split()[0]] for x in GRID.split(", ")) for c in cells], GRID)
    return grid.repartition(len(cells)).mapInPandas(run, FOUND)


def grid(vary: str, values, algorithms=("piecewise", *PRESETS), seeds=(0,), **fixed) -> list[dict]:
    base = {"k": 10, "k_ini": 10, "m": 20, "d": 10, "n": 100, "mean_length": 20, "jitter": "tick"} | fixed
    out = []
    for value in values:
        for algorithm in algorithms:
            for seed in seeds:
                cell = base | {vary: value, "algorithm": algorithm, "seed": seed}
                out.append({k: (v(cell) if callable(v) else v) for k, v in cell.items()})
    return out


def cr_by_alphabet(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, grid("m", (10, 20, 30, 40, 50), d=lambda c: c["m"] // 2, mean_length=100, seeds=SEEDS))


def cr_by_dependence(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, grid("d", (0, 3, 6, 9, 12, 15, 29), m=30, mean_length=100, seeds=SEEDS))


def states_by_planted_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, grid("k", (5, 10, 15, 20, 25), tuple(PRESETS), k_ini=lambda c: c["k"] + 10, seeds=SEEDS), merge=True)


def states_by_initial_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep(spark, grid("k_ini", (4, 7, 10, 15, 20, 25, 30), seeds=SEEDS))


def timed(line: Timeline, names: list[tuple[str, int]]) -> list[tuple[int, float, float]]:
    """Rounds, seconds of the start and seconds per round of each (algorithm, K) on a timeline."""

    def work(line: Timeline, name: tuple[str, int]) -> tuple[int, float, float]:
        began = time.perf_counter()
        if name[0] == "piecewise":
            baselines.piecewise_summary(line)
            return 1, 0.0, time.perf_counter() - began
        found = summarize(line, name[1], *PRESETS[name[0]], 100, OPTIONS)
        return found.rounds, time.perf_counter() - began - sum(found.seconds), float(np.mean(found.seconds or [0.0]))

    line.persist()
    try:
        return each_alone(line, names, work)
    finally:
        line.unpersist()


def split_line(spark: SparkSession, sf_dir: str, parts: int) -> Timeline:
    return build_timeline(logs.split_event_log(spark, sf_dir, parts), TimelineSpec(width=10 * MINUTE))


def runtime_by_alphabet(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event log in ten-minute ticks, its types split into 2 to 10 each."""
    rows, names = [], [(algorithm, 10) for algorithm in ("piecewise", *PRESETS)]
    for parts in (2, 4, 6, 8, 10):
        line = split_line(spark, sf_dir, parts)
        rows += [(name, line.m, *found) for (name, _), found in zip(names, timed(line, names))]
    return spark.createDataFrame(rows, "algorithm string, m int, rounds int, start_seconds double, seconds_per_round double")


def runtime_by_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event log in ten-minute ticks, its types split into 4 each, from 5 to 25 states on."""
    names = [(algorithm, k) for k in (5, 10, 15, 20, 25) for algorithm in ("piecewise", *PRESETS)]
    rows = [(*name, *found) for name, found in zip(names, timed(split_line(spark, sf_dir, 4), names))]
    return spark.createDataFrame(rows, "algorithm string, k int, rounds int, start_seconds double, seconds_per_round double")


def cr_by_jitter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two readings of the noise of planted rates: drawn anew for each tick, or once for each segment."""
    return sweep(spark, grid("jitter", ("tick", "segment"), mean_length=100, seeds=SEEDS))


def cr_by_carrier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five algorithms on logs of the given tables with 3 to 25 event types, a tick per day."""
    logs_by_name = {
        "order_status": logs.order_log(spark, sf_dir, "status"), "order_priority": logs.order_log(spark, sf_dir, "priority"), "part_type": logs.shipment_log(spark, sf_dir, "p_type"),
        "order_pair": logs.order_log(spark, sf_dir, "pair"), "part_brand": logs.shipment_log(spark, sf_dir),
    }
    local = {name: to_local(build_timeline(log, TimelineSpec(width=oracle.DAY))) for name, log in logs_by_name.items()}
    schema = "carrier string, m int, ticks long, algorithm string, total_bits double, relative double, states int, segments int, rounds int, converged boolean"

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for name in frame["carrier"]:
                rows = [(name, local[name].m, len(local[name].present), *row) for row in compared(local[name])]
                yield pd.DataFrame(rows, columns=[x.split()[0] for x in schema.split(", ")])

    names = spark.createDataFrame([(name,) for name in local], "carrier string")
    return names.repartition(len(local), "carrier").mapInPandas(run, schema)


def recovery(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A planted log through the data source, and how well each algorithm finds its states, boundaries and rates again."""
    spec = SynthSpec(k=4, m=10, n=60, d=4, mean_length=60, seed=7)
    line = build_timeline(planted_log(spark, spec).select("seq_id", "ts", "event"), TimelineSpec(width=1), [f"e{j:04d}" for j in range(spec.m)]).persist()
    first = line.ticks.agg(F.min("bin")).first()[0]
    planted = planted_truth(spark, spec).withColumn("start_t", F.col("start_t") - F.lit(first) + 1)
    truth = planted.select("seq_id", F.explode(F.sequence("start_t", F.col("start_t") + F.col("len") - 1)).alias("t"), "truth")
    rows = []
    for name, found in zip(PRESETS, each_alone(line, [*PRESETS], lambda line, name: summarize(line, spec.k, *PRESETS[name], 1, OPTIONS))):
        path = decode(line, found.machine).persist()
        scores = metrics.agreement(metrics.matrix_of(metrics.contingency(path, truth)))
        scores["boundary_f1"] = metrics.boundary_f1(path_to_segments(path), planted, 2)
        scores["machine_error"] = metrics.machine_error(found.machine, planted_machine(spec))
        rows += [(name, measure, float(x)) for measure, x in scores.items()]
        path.unpersist()
    return spark.createDataFrame(rows, "algorithm string, measure string, value double")


def replay_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    """States learned from the planted replay of the events table, from ten states more than planted."""
    line, truth = relational.replay(spark, sf_dir)
    truth = truth.persist()

    def work(line: Timeline, name: str) -> tuple[LearnResult, int]:
        found = summarize(line, 13, *PRESETS[name], 1, OPTIONS)
        return found, merge_states(found, line, OPTIONS).n_states

    def row(name: str, learned: tuple[LearnResult, int]) -> tuple:
        found, merged = learned
        scores = metrics.agreement(metrics.matrix_of(metrics.contingency(decode(line, found.machine), truth)))
        return name, found.n_states, found.rounds, found.converged, merged, scores["ari"]

    return spark.createDataFrame(each_alone(line, [*PRESETS], work, row), "algorithm string, states int, rounds int, converged boolean, merged_states int, ari double")


# -- the event log on four timelines


def compared(line: Timeline | LocalLog, k: int = 4, seed: int = 1, options: LearnOptions = OPTIONS) -> list[tuple]:
    """Algorithm, total bits, these relative to the piecewise baseline, states, segments, rounds, and whether the stop test was met."""

    def work(line: Timeline | LocalLog, name: str) -> baselines.PiecewiseResult | LearnResult:
        return baselines.piecewise_summary(line) if name == "piecewise" else summarize(line, k, *PRESETS[name], seed, options)

    base, *learned = each_alone(line, ["piecewise", *PRESETS], work)
    rows = [("piecewise", base.total, 1.0, base.n_segments, base.n_segments, 1, True)]
    for name, found in zip(PRESETS, learned):
        total = found.ledger()["total"]
        rows.append((name, total, total / base.total if base.total else None, found.n_states, found.stats.n_segments(), found.rounds, found.converged))
    return rows


def compare_algorithms(spark: SparkSession, line: Timeline, k: int = 4, seed: int = 1, options: LearnOptions = OPTIONS) -> DataFrame:
    """The five algorithms on one timeline."""
    line.persist()
    try:
        rows = compared(line, k, seed, options)
    finally:
        line.unpersist()
    return spark.createDataFrame(rows, "algorithm string, total_bits double, relative double, states int, segments int, rounds int, converged boolean")


def table3(width: int, mode: str = "binned", wide: bool = False):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return compare_algorithms(spark, build_timeline(logs.event_log(spark, sf_dir, wide), TimelineSpec(mode, width)))

    return query


def dependence_on_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Types that copy others except in a tenth of the ticks: correlation planted on the given log."""
    line = build_timeline(logs.event_log(spark, sf_dir), TimelineSpec(width=10 * MINUTE))
    out = None
    for d in (0, 5):
        copies = [
            F.when((F.array_contains("present", j % line.m)) != (F.pmod(F.col("t") * 7919 + j * 104729, F.lit(1000)) < 100), F.lit(line.m + j)) for j in range(d)
        ]
        present = F.array_compact(F.concat("present", F.array(*copies).cast("array<int>"))) if copies else F.col("present")
        wider = Timeline(line.ticks.withColumn("present", present), line.alphabet + [f"copy{j}" for j in range(d)], line.spec)
        rows = compare_algorithms(spark, wider, options=OPTIONS).withColumn("d", F.lit(d))
        out = rows if out is None else out.unionByName(rows)
    return out


# -- other carriers


def _segments_of(line: Timeline, result: LearnResult) -> DataFrame:
    return path_to_segments(decode(line, result.machine))


def flagship(spark: SparkSession, sf_dir: str, k: int = 3) -> DataFrame:
    """The event log by the hour, summarised: segments of a learned machine."""
    line = relational.hourly(spark, sf_dir).persist()
    return _segments_of(line, learn(line, random_machine(k, line.m, seed=1), OPTIONS))


def preset_query(name: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        family, start = PRESETS[name]
        line = build_timeline(logs.event_log(spark, sf_dir), TimelineSpec(width=10 * MINUTE)).persist()
        found = summarize(line, 4, family, start, 1, OPTIONS)
        return spark.createDataFrame([(c, float(b)) for c, b in found.ledger().items()] + [("states", float(found.n_states)), ("rounds", float(found.rounds))], "component string, value double")

    return query


def objective_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = build_timeline(logs.event_log(spark, sf_dir), TimelineSpec(width=10 * MINUTE)).persist()
    found = learn(line, random_machine(4, line.m, seed=1), replace(OPTIONS, dynamics="exact"))
    return spark.createDataFrame([(i // 2 + 1, "machine" if i % 2 else "path", float(q)) for i, q in enumerate(found.trace)], "round int, half string, bits double")


def text_line(spark: SparkSession, sf_dir: str) -> Timeline:
    """The lines of documents as kept ticks, stop words as types."""
    return whole_timeline(logs.text_bins(spark, sf_dir), logs.stop_words(), TimelineSpec(width=1))


def _text(spark: SparkSession, sf_dir: str, merge: bool = True) -> tuple[Timeline, LearnResult]:
    line = text_line(spark, sf_dir)
    found = learn(line, random_machine(8, line.m, seed=3, sticky=4.0), OPTIONS)
    return line, merge_states(found, line, OPTIONS) if merge else found


def text_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the states of the text timeline look like: their frequent words, share, stay and successor."""
    line, found = _text(spark, sf_dir)
    rows = [(d["state"], d["share"], ",".join(d["frequent"][:8]), d["dwell"], d["next"]) for d in metrics.describe_states(found.machine, found.stats, line.alphabet, often=0.3)]
    return spark.createDataFrame(rows, "state int, share double, frequent string, dwell double, next int")


def text_state_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Learned states of text lines against the language of their documents."""
    line, found = _text(spark, sf_dir)
    first = line.ticks.agg(F.min("bin")).first()[0]
    truth = logs.text_langs(spark, sf_dir).select(F.lit(0).cast("long").alias("seq_id"), (F.col("t") - F.lit(first) + 1).alias("t"), F.col("lang").alias("truth"))
    scores = metrics.agreement(metrics.matrix_of(metrics.contingency(decode(line, found.machine), truth)))
    return spark.createDataFrame([(k, float(v)) for k, v in scores.items()] + [("states", float(found.n_states))], "measure string, value double")


def two_state_demo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Thirty ticks in which A-heavy and B-heavy stretches alternate: two states, used again and again."""
    rows = [(0, t, e) for t in range(1, 31) for e, hit in (("A", (t // 8) % 2 == 0 and t % 5 != 0 or t % 11 == 0), ("B", (t // 8) % 2 == 1 and t % 4 != 0)) if hit]
    line = build_timeline(spark.createDataFrame(rows, "seq_id long, ts long, event string"), TimelineSpec(width=1)).persist()
    return _segments_of(line, summarize(line, 2, start="clustered", n_segments=8))


def conversation_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = build_timeline(logs.conversation_log(spark, sf_dir), TimelineSpec("compact", 1)).persist()
    return _segments_of(line, learn(line, random_machine(2, line.m, seed=2), OPTIONS))


def per_user_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One machine for the logs of all users, a path for each."""
    line = build_timeline(logs.event_log(spark, sf_dir, per_user=True), TimelineSpec("compact", oracle.HOUR)).persist()
    return _segments_of(line, learn(line, random_machine(3, line.m, seed=2), OPTIONS))


def embedding_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Signs of embeddings as 64 event types; the label is the truth that the states are held against."""
    line = build_timeline(logs.embedding_log(spark, sf_dir), TimelineSpec("compact", 1)).persist()
    found = learn(line, random_machine(4, line.m, seed=2), OPTIONS)
    labels = logs.table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("bin"), F.col("label").alias("truth"))
    truth = line.ticks.select("seq_id", "t", "bin").join(labels, "bin")  # a vector without a positive value has no tick
    table = metrics.contingency(decode(line, found.machine), truth)
    return table.select("truth", "state", "n")


def tree_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weights of a chain, of its greedy update and of the best tree, over the hourly log as one state."""
    root, edge = tree_weights(*relational.whole_counts(spark, sf_dir))
    chain = np.arange(len(root)) - 1
    trees = {"chain": chain, "greedy": update_tree_greedy(chain, root, edge), "exact": update_tree_exact(root, edge)}
    rows = [(name, round(tree_weight(p, root, edge), 6), ",".join(map(str, p.tolist()))) for name, p in trees.items()]
    return spark.createDataFrame(rows, "tree string, log2_weight double, parents string")


def piecewise_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The baseline on daily ticks: greedy and exact cuts, greedy and exact groups."""
    log, rows = relational.daily_log(spark, sf_dir), []
    for segmentation in ("greedy", "dp"):
        for grouping in ("greedy", "dp"):
            found = baselines.piecewise_summary(log, segmentation, grouping)
            rows.append((segmentation, grouping, found.n_segments, round(found.total, 6), sum(map(len, found.groups))))
    return spark.createDataFrame(rows, "segmentation string, grouping string, segments int, bits double, groups int")


def piecewise_clustered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The baseline's own segments of the text timeline, and groups of their local models found afterwards."""
    line = text_line(spark, sf_dir)
    found = baselines.piecewise_summary(line)
    group = baselines.piecewise_then_cluster(found, 4)
    return spark.createDataFrame([(int(a), int(n), int(g)) for a, n, g in zip(found.segments.start, found.segments.size, group)], "start_t long, len long, cluster int")


def bottom_up(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event bits of the three merge strategies at the same number of segments."""
    line = build_timeline(logs.event_log(spark, sf_dir), TimelineSpec(width=oracle.HOUR, block_ticks=200)).persist()
    rows = [(s, len(found), round(found.event_bits(), 6)) for s in ("exact", "blocked", "batched") for found in [bottom_up_segments(line, 20, s)]]
    return spark.createDataFrame(rows, "strategy string, segments int, bits double")


def machine_from_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = relational.hourly(spark, sf_dir).persist()
    machine = clustered_machine(line, 3, 24)
    return spark.createDataFrame([(s, j, float(machine.if_absent[s, j])) for s in range(machine.k) for j in range(machine.m)], "state int, event_idx int, p double")


def state_merging(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = build_timeline(logs.event_log(spark, sf_dir), TimelineSpec(width=10 * MINUTE)).persist()
    found = learn(line, random_machine(5, line.m, seed=4), OPTIONS)
    merged = merge_states(found, line, OPTIONS)
    return spark.createDataFrame([("learned", found.n_states, found.ledger()["total"]), ("merged", merged.n_states, merged.ledger()["total"])], "stage string, states int, total_bits double")


def prediction(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = relational.hourly(spark, sf_dir).persist()
    found = learn(line, random_machine(3, line.m, seed=1), OPTIONS).machine
    stay = expected_dwell(found)
    rows = [(s, h, t, float(p), float(stay[s])) for s in range(found.k) for h in (1, 6, 24) for t, p in enumerate(predict_next(found, s, h))]
    return spark.createDataFrame(rows, "state int, horizon int, next int, p double, dwell double")


def planted_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The generator over segments of the event log, an hour each and as long as it has events: planted events by state and type."""
    spec = SynthSpec(k=4, m=8, d=3, seed=5)
    hour = bin_of(F.col("ts"), relational.HOURLY)
    hours = logs.table(spark, sf_dir, "events").filter("ts is not null").groupBy(hour.alias("number")).agg(F.count("*").alias("size"))
    ahead = Window.orderBy("number").rowsBetween(Window.unboundedPreceding, -1)  # a row per hour
    state = F.pmod(F.pmod((F.col("number") + 1) * F.lit(48271), F.lit(oracle.PRIME)), F.lit(spec.k)).cast("int")
    segments = hours.select("number", (F.coalesce(F.sum("size").over(ahead), F.lit(0)) + 1).alias("start_t"), "size", state.alias("state"))
    rows = planted_on(segments.repartition("number"), spec)
    return rows.groupBy("state", "event").agg(F.count("*").alias("n"), F.countDistinct("ts").alias("ticks"))


def online_decode(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event log replayed as a stream of ticks and decoded with a frozen machine, a day behind."""
    batch = relational.hourly(spark, sf_dir)
    machine = relational.fixed_machine(3, batch.m)
    events = spark.readStream.schema(logs.table(spark, sf_dir, "events").schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    first = batch.ticks.agg(F.min("bin")).first()[0]
    types = F.broadcast(alphabet_frame(spark, batch.alphabet))
    t = bin_of(F.col("ts"), batch.spec) - F.lit(first) + 1
    numbered = events.withColumnRenamed("event_type", "event").join(types, "event").select(F.lit(0).cast("long").alias("seq_id"), t.alias("t"), "event_idx")
    states = streams.decode_stream(numbered, machine, 24)
    name = f"online_{time.time_ns()}"
    query = states.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def queries() -> dict:
    presets = {name: preset_query(name) for name in PRESETS}
    return presets | {
        "summary_segments": flagship,
        "table3_compact": table3(oracle.SECOND, "compact"),
        "table3_minute": table3(MINUTE),
        "table3_ten_minutes": table3(10 * MINUTE),
        "table3_hour": table3(oracle.HOUR),
        "table3_wide_ten_minutes": table3(10 * MINUTE, wide=True),
        "cr_by_alphabet": cr_by_alphabet,
        "cr_by_dependence": cr_by_dependence,
        "dependence_on_events": dependence_on_events,
        "states_by_planted_k": states_by_planted_k,
        "states_by_initial_k": states_by_initial_k,
        "runtime_by_alphabet": runtime_by_alphabet,
        "runtime_by_states": runtime_by_states,
        "objective_trace": objective_trace,
        "text_states": text_states,
        "text_state_agreement": text_state_agreement,
        "two_state_demo": two_state_demo,
        "conversation_states": conversation_states,
        "per_user_states": per_user_states,
        "embedding_states": embedding_states,
        "tree_update": tree_update,
        "piecewise_cost": piecewise_cost,
        "piecewise_clustered": piecewise_clustered,
        "bottom_up_strategies": bottom_up,
        "machine_from_clusters": machine_from_clusters,
        "cr_by_carrier": cr_by_carrier,
        "cr_by_jitter": cr_by_jitter,
        "recovery": recovery,
        "replay_states": replay_states,
        "table3_wide_hour": table3(oracle.HOUR, wide=True),
        "state_merging": state_merging,
        "prediction": prediction,
        "planted_source": planted_source,
        "online_decode": online_decode,
    }
