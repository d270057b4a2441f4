"""Clustering start: segments, K groups of their models, and a machine from the groups.

A log in the program is cut and grouped as a whole. A timeline is cut block by block, each block down to its
share of the segments; their models stay where they are, K-means ships centres to them and gets sums back, and
the machine is counted in one more pass, which cuts each block again and looks its segments' groups up. The
driver holds centres, counts of K states and one row per partition, whatever the length of the log. Up to
MOST_LOCAL models are fetched once and go through the same rounds in the program, which saves a job each.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark import RDD, StorageLevel
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.costs import CLAMP, DIVERGENCES, event_kl, tree_kl
from ..plans.machine import StateMachine
from .blocks import Marked, Packed, blocks_of, packed_of, tick_rows
from .decode import Stats, count_path, gathered, shared
from .fit import _ratio, fit_independent, fit_tree, tree_weights, update_tree_exact
from .segment import Segments, bottom_up_segments, default_segments, heap_merge, run_segments
from .timeline import LocalLog, Timeline, count_ticks


def nearest(p: np.ndarray, centres: np.ndarray, divergence: str = "event_kl") -> tuple[np.ndarray, np.ndarray]:
    """Centre of least divergence of each model, ties to the first, and that divergence."""
    measure = DIVERGENCES[divergence]
    if measure in (event_kl, tree_kl):  # the same numbers, with the logarithms of the models taken once
        p = np.clip(p, CLAMP, 1 - CLAMP)
        bits, known = np.log2(p), np.clip(centres, CLAMP, 1 - CLAMP)
        away = np.stack([((p - c) * (bits - b)).sum(axis=-1) for c, b in zip(known, np.log2(known))], axis=1)
    else:
        away = np.stack([measure(p, c) for c in centres], axis=1)
    group = away.argmin(axis=1)
    return group, np.take_along_axis(away, group[:, None], 1)[:, 0]


def cluster_models(p: np.ndarray, weight: np.ndarray, k: int, divergence: str = "event_kl", seed: int = 0, rounds: int = 50) -> np.ndarray:
    """Group of each model (rows of probabilities) by K-means under a symmetric divergence.

    Seeds are spread in proportion to their divergence from the seeds before; a group that runs empty starts
    again at the model farthest from its centre. Models are one row per segment, as many as the user asked for.
    """
    measure = DIVERGENCES[divergence]
    rng = np.random.Generator(np.random.Philox(seed))
    k = min(k, len(p))
    centres = p[[rng.choice(len(p), p=weight / weight.sum())]]
    far = measure(p, centres[0])
    while len(centres) < k:
        chance = weight * far
        pick = rng.choice(len(p), p=chance / chance.sum()) if chance.sum() > 0 else int(rng.integers(len(p)))
        centres = np.vstack([centres, p[pick]])
        far = np.minimum(far, measure(p, p[pick]))
    group = np.full(len(p), -1)
    for _ in range(rounds):
        new, away = nearest(p, centres, divergence)
        for empty in np.setdiff1d(np.arange(k), new):
            far_off = int(away.argmax())
            new[far_off], away[far_off] = empty, 0
        if np.array_equal(new, group):
            break
        group = new
        for g in range(k):
            own = group == g
            if own.any():
                centres[g] = np.average(p[own], axis=0, weights=weight[own])
    return np.unique(group, return_inverse=True)[1]


def segment_stats(timeline: Timeline, segments: Segments, group: np.ndarray, k: int, pairs: bool) -> Stats:
    """Counts along the path that gives each segment its group's state; one pass over the ticks."""
    if isinstance(timeline, LocalLog):
        states = np.repeat(group, segments.size)
        empty = StateMachine.independent(np.zeros(k), np.zeros((k, k)), np.zeros((k, timeline.m)))
        return count_path(timeline.present, np.arange(1, len(states) + 1), 0, states, None, empty, pairs)
    shipped = shared(timeline, (segments.seq, segments.start, group))
    m = timeline.m
    empty = StateMachine.independent(np.zeros(k), np.zeros((k, k)), np.zeros((k, m)))

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seqs, starts, groups = shipped.value
        total = Stats.zero(k, m, pairs)
        for seq, block, t, present in blocks_of(batches, m):
            a, b = np.searchsorted(seqs, [seq, seq + 1])
            at = np.searchsorted(starts[a:b], t, side="right") - 1
            states = groups[a:b][at]
            before = None if block == 0 else int(groups[a:b][np.searchsorted(starts[a:b], t[0] - 1, side="right") - 1])
            total.add(count_path(present, t, seq, states, before, empty, pairs))
        yield pa.RecordBatch.from_arrays([pa.array([total.pack()], pa.binary())], names=["stats"])

    out = Stats.zero(k, m, pairs)
    for r in gathered(timeline, count, "stats binary").to_pylist():
        out.add(Stats.unpack(r["stats"], k, m, pairs))
    return out


def segment_bits(timeline: Timeline, segments: Segments, group: np.ndarray, machine: StateMachine) -> np.ndarray:
    """Event bits of each segment under its group's state, for either family; one pass over the ticks."""

    def add(out: np.ndarray, at: np.ndarray, states: np.ndarray, present: np.ndarray) -> None:
        patterns, which = np.unique(present, axis=0, return_inverse=True)
        np.add.at(out, at, machine.bits(patterns)[which.ravel(), states])

    out = np.zeros(len(segments))
    if isinstance(timeline, LocalLog):
        at = np.repeat(np.arange(len(segments)), segments.size)
        add(out, at, group[at], timeline.present)
        return out
    shipped = shared(timeline, (segments.seq, segments.start, group))
    m = timeline.m

    def price(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seqs, starts, groups = shipped.value
        for seq, _, t, present in blocks_of(batches, m):
            a, b = np.searchsorted(seqs, [seq, seq + 1])
            at = a + np.searchsorted(starts[a:b], t, side="right") - 1
            found = np.zeros(at[-1] - at[0] + 1)
            add(found, at - at[0], groups[at], present)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(at[0], at[-1] + 1)), pa.array(found)], names=["segment", "bits"])

    for r in gathered(timeline, price, "segment long, bits double").to_pylist():
        out[r["segment"]] += r["bits"]
    return out


def segment_dynamics(segments: Segments, group: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Start and transition shares counted over segments instead of ticks."""
    same = segments.seq[1:] == segments.seq[:-1]
    moves = np.zeros((k, k))
    np.add.at(moves, (group[:-1][same], group[1:][same]), 1)
    return np.bincount(group, minlength=k) / max(1, len(group)), _ratio(moves, moves.sum(axis=1, keepdims=True), 1 / k)


def shared_tree(stats: Stats, shape: str = "global_exact") -> np.ndarray:
    """One tree for all models: the best one of the whole log, a star or a chain."""
    m = stats.ones.shape[1]
    if shape == "star":
        return np.r_[-1, np.zeros(m - 1, int)]
    if shape == "chain":
        return np.arange(m) - 1
    root, edge = tree_weights(int(stats.n.sum()), stats.ones.sum(axis=0), stats.both.sum(axis=0))
    return update_tree_exact(root, edge)


def edge_counts(timeline: Timeline, segments: Segments, parent: np.ndarray) -> np.ndarray:
    """Per segment and type: ticks in which the type and its parent are both present, 0 for the root; one pass over the ticks.

    A row per segment, as wide as the segments themselves, whatever the size of the log.
    """
    up, child = np.maximum(parent, 0), parent >= 0

    def joint(present: np.ndarray, first: np.ndarray) -> np.ndarray:
        return np.add.reduceat((present > 0) & (present[:, up] > 0) & child, first, axis=0, dtype=np.int64)

    if isinstance(timeline, LocalLog):
        return joint(timeline.present, np.r_[0, np.cumsum(segments.size)[:-1]]) if len(segments) else np.zeros(segments.ones.shape, np.int64)
    shipped = shared(timeline, (segments.seq, segments.start))
    m = timeline.m

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seqs, starts = shipped.value
        for seq, _, t, present in blocks_of(batches, m):
            a, b = np.searchsorted(seqs, [seq, seq + 1])
            at = a + np.searchsorted(starts[a:b], t, side="right") - 1
            first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
            found = joint(present, first).astype("<i4")
            yield pa.RecordBatch.from_arrays([pa.array(at[first], pa.int64()), pa.array([x.tobytes() for x in found], pa.binary())], names=["segment", "both"])

    out = np.zeros((len(segments), m), np.int64)
    for r in gathered(timeline, count, "segment long, both binary").to_pylist():
        out[r["segment"]] += np.frombuffer(r["both"], "<i4")
    return out


def conditional_rows(size: np.ndarray, ones: np.ndarray, both: np.ndarray, parent: np.ndarray) -> np.ndarray:
    """Per segment: the root's probability and both conditionals of every edge of the shared tree, in a row."""
    size, child = size[:, None], np.flatnonzero(parent >= 0)
    up = np.where(parent < 0, 0, ones[:, np.maximum(parent, 0)])
    marginal = _ratio(ones, size, 0)
    if_absent = _ratio(ones - both, size - up, marginal)
    if_present = _ratio(both[:, child], up[:, child], marginal[:, child])
    return np.hstack([if_absent, if_present])


def conditional_models(timeline: Timeline, segments: Segments, parent: np.ndarray) -> np.ndarray:
    return conditional_rows(segments.size, segments.ones, edge_counts(timeline, segments, parent), parent)


@dataclass(frozen=True)
class BlockCut:
    """How a block is cut: down to its share of the segments, each with a model, of occurrences or along a tree."""

    m: int
    ticks: int
    n_segments: int
    parent: np.ndarray | None

    def segments(self, seq: int, t: np.ndarray, present: np.ndarray) -> Segments:
        quota = max(1, round(self.n_segments * len(t) / max(1, self.ticks)))
        return self.of(seq, t, present, np.array([len(t)])) if quota == 1 else heap_merge(run_segments(seq, t, present), quota)

    def of(self, seq: int, t: np.ndarray, present: np.ndarray, size: np.ndarray) -> Segments:
        """The segments of a block by their lengths."""
        first = np.cumsum(size) - size
        return Segments(np.full(len(size), seq), t[first], size, np.add.reduceat(present, first, axis=0, dtype=np.int64))

    def models(self, found: Segments, t: np.ndarray, present: np.ndarray) -> np.ndarray:
        if self.parent is None:
            return found.ones / found.size[:, None]
        up = np.maximum(self.parent, 0)
        joint = np.add.reduceat((present > 0) & (present[:, up] > 0) & (self.parent >= 0), found.start - t[0], axis=0, dtype=np.int64)
        return conditional_rows(found.size, found.ones, joint, self.parent)

    def __call__(self, seq: int, t: np.ndarray, present: np.ndarray) -> tuple[Segments, np.ndarray]:
        found = self.segments(seq, t, present)
        return found, self.models(found, t, present)


def cut_blocks(batches: Iterable[pa.RecordBatch], m: int, cut: BlockCut) -> Iterator[tuple]:
    """(seq_id, block, t, observations, segments, models) of whole blocks; those that come marked are not cut again."""
    if isinstance(batches, Marked):
        for seq, block, t, present, size in batches.cut():
            found = cut.of(seq, t, present, size)
            yield seq, block, t, present, found, cut.models(found, t, present)
        return
    for seq, block, t, present in blocks_of(batches, m):
        yield seq, block, t, present, *cut(seq, t, present)


def over_cuts(timeline: Timeline, cut: BlockCut, kernel: Callable[[Iterable[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> RDD | None:
    """What the kernel gives for the packed chunks of a longer kept timeline. All passes that cut alike share the cuts."""
    packed = packed_of(timeline)
    if packed is None:
        return None
    m, alike = timeline.m, replace(cut, parent=None)
    if not cut.n_segments:
        return packed.rdd.mapPartitions(lambda chunks: kernel(Packed(chunks, m)))
    marked = packed.marks((cut.ticks, cut.n_segments), lambda seq, t, present: alike.segments(seq, t, present).size)
    return marked.mapPartitions(lambda chunks: kernel(Marked(chunks, m)))


def segment_models(timeline: Timeline, cut: BlockCut, here: bool = False) -> DataFrame | RDD | pa.Table:
    """(seq, start, size, model) of all segments of all blocks; models as packed doubles. ``here``: a table of a held timeline."""
    m = timeline.m

    def models(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, _, _, _, found, p in cut_blocks(batches, m, cut):
            yield pa.RecordBatch.from_arrays([pa.array(found.seq), pa.array(found.start), pa.array(found.size), pa.array([x.tobytes() for x in p.astype("<f8")], pa.binary())], names=["seq", "start", "size", "model"])

    schema = "seq long, start long, size long, model binary"
    if here:
        return gathered(timeline, models, schema)
    rows = over_cuts(timeline, cut, models)
    return tick_rows(timeline.ticks).mapInArrow(models, schema) if rows is None else rows


#: Most segments whose models are fetched; more stay where they are.
MOST_LOCAL = 50_000


class Models:
    """Models of segments, (seq, start, size, model): kernels run over them where they lie, or here if they are few."""

    def __init__(self, rows: DataFrame | RDD | pa.Table, most_local: int = MOST_LOCAL):
        self.rows, self.batches = None, None
        if isinstance(rows, pa.Table):
            self.batches = rows.to_batches()
            return
        if isinstance(rows, RDD):
            self.rows = rows.persist(StorageLevel.MEMORY_AND_DISK)
            self.batches = rows.collect() if rows.map(lambda batch: batch.num_rows).sum() <= most_local else None
            return
        self.rows = rows.persist()
        self.batches = self.rows.toArrow().to_batches() if self.rows.count() <= most_local else None

    def unpersist(self) -> None:
        if self.rows is not None:
            self.rows.unpersist()

    def through(self, kernel: Callable[[Iterable[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> Iterator[dict]:
        """Rows that the kernel gives for all partitions."""
        if self.batches is not None:
            for batch in kernel(iter(self.batches)):
                yield from batch.to_pylist()
            return
        if isinstance(self.rows, RDD):
            for batch in self.rows.mapPartitions(kernel).collect():
                yield from batch.to_pylist()
            return
        yield from self.rows.mapInArrow(kernel, schema).toArrow().to_pylist()


def _models_of(batch: pa.RecordBatch) -> np.ndarray:
    return np.frombuffer(b"".join(batch.column(3).to_pylist()), "<f8").reshape(batch.num_rows, -1)


def _draw(seed: int, round_: int, seq: np.ndarray, start: np.ndarray) -> np.ndarray:
    """A number in (0, 1) per segment, the same for every partitioning."""
    own = np.array([((seed * 1000 + round_ + 1) * 0xD6E8FEB86659FD93) & (2**64 - 1)], np.uint64)
    x = seq.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + start.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F) + own
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return ((x >> np.uint64(11)).astype(float) + 0.5) / 2**53


def seed_centres(models: Models, k: int, divergence: str, seed: int) -> np.ndarray:
    """Seeds one after the other, each drawn in proportion to ticks times divergence from the seeds before.

    Every segment draws an exponential waiting time at that rate and the least one is taken: one row per partition.
    """
    centres = np.empty((0, 0))
    for round_ in range(k):

        def race(batches: Iterable[pa.RecordBatch], known=centres, round_=round_) -> Iterator[pa.RecordBatch]:
            best = None
            for batch in batches:
                if not batch.num_rows:
                    continue
                seq, start, size = (batch.column(c).to_numpy() for c in range(3))
                p = _models_of(batch)
                rate = size * (nearest(p, known, divergence)[1] if len(known) else 1.0)
                with np.errstate(divide="ignore"):
                    wait = np.where(rate > 0, -np.log(_draw(seed, round_, seq, start)) / rate, np.inf)
                i = int(np.lexsort((start, seq, wait))[0])
                mine = (float(wait[i]), int(seq[i]), int(start[i]), p[i].tobytes())
                best = min(best, mine) if best else mine
            if best:
                yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(best, (pa.float64(), pa.int64(), pa.int64(), pa.binary()))], names=["wait", "seq", "start", "model"])

        raced = models.through(race, "wait double, seq long, start long, model binary")
        found = min(raced, key=lambda r: (r["wait"], r["seq"], r["start"]), default=None)
        if found is None or (len(centres) and not np.isfinite(found["wait"])):  # no segment, or all equal to some seed
            break
        row = np.frombuffer(found["model"], "<f8")[None, :]
        centres = np.vstack([centres, row]) if len(centres) else row
    return centres


def distributed_centres(models: Models, k: int, divergence: str = "event_kl", seed: int = 0, rounds: int = 50) -> np.ndarray:
    """Centres of K groups of (seq, start, size, model): every round ships the centres and adds up one row per partition.

    A group that runs empty starts again at the model farthest from its centre. Rounds end when no model changes its group.
    """
    centres, mark = seed_centres(models, k, divergence, seed), None
    for _ in range(rounds if len(centres) else 0):

        def assign(batches: Iterable[pa.RecordBatch], known=centres) -> Iterator[pa.RecordBatch]:
            weight, total, seen, far = np.zeros(len(known)), np.zeros(known.shape), 0, (-1.0, 0, 0, b"")
            for batch in batches:
                if not batch.num_rows:
                    continue
                seq, start, size = (batch.column(c).to_numpy() for c in range(3))
                p = _models_of(batch)
                group, away = nearest(p, known, divergence)
                np.add.at(weight, group, size)
                np.add.at(total, group, p * size[:, None])
                word = (seq.astype(np.uint64) * np.uint64(31) + start.astype(np.uint64) + np.uint64(1)) * (group.astype(np.uint64) + np.uint64(7)) * np.uint64(0x9E3779B97F4A7C15)
                seen = (seen + int((word ^ (word >> np.uint64(29))).sum(dtype=np.uint64))) & (2**63 - 1)
                i = int(np.lexsort((start, seq, -away))[0])
                far = max(far, (float(away[i]), -int(seq[i]), -int(start[i]), p[i].tobytes()))
            yield pa.RecordBatch.from_arrays(
                [pa.array([weight.tobytes()], pa.binary()), pa.array([total.tobytes()], pa.binary()), pa.array([seen], pa.int64()), pa.array([far[0]]), pa.array([far[1]], pa.int64()), pa.array([far[2]], pa.int64()), pa.array([far[3]], pa.binary())],
                names=["weight", "total", "mark", "away", "seq", "start", "model"],
            )

        weight, total, now, farthest = np.zeros(len(centres)), np.zeros(centres.shape), 0, []
        for r in models.through(assign, "weight binary, total binary, mark long, away double, seq long, start long, model binary"):
            weight += np.frombuffer(r["weight"])
            total += np.frombuffer(r["total"]).reshape(total.shape)
            now = (now + r["mark"]) & (2**63 - 1)
            farthest.append((r["away"], r["seq"], r["start"], r["model"]))
        farthest = sorted((f for f in farthest if f[0] > 0), reverse=True)
        empty = np.flatnonzero(weight == 0)
        if now == mark and not (len(empty) and farthest):
            break
        mark = now
        centres = np.where(weight[:, None] > 0, _ratio(total, weight[:, None], 0), centres)
        for g, f in zip(empty, farthest):
            centres[g] = np.frombuffer(f[3], "<f8")
    return centres


def grouped_stats(timeline: Timeline, cut: BlockCut, centres: np.ndarray, divergence: str, pairs: bool) -> Stats:
    """Counts along the path that gives each segment the state of its nearest centre; blocks are cut as for the models."""
    m, k = timeline.m, len(centres)
    empty = StateMachine.independent(np.zeros(k), np.zeros((k, k)), np.zeros((k, m)))

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, ends = Stats.zero(k, m, pairs), []
        for seq, block, t, present, found, p in cut_blocks(batches, m, cut):
            states = np.repeat(nearest(p, centres, divergence)[0], found.size)
            total.add(count_path(present, t, seq, states, None, empty, pairs))
            if block or len(t) >= full:  # others are all of their sequence
                ends.append((seq, block, int(states[0]), int(states[-1])))
        yield pa.RecordBatch.from_arrays([pa.array([total.pack()], pa.binary()), *(pa.nulls(1, t) for t in (pa.int64(), pa.int64(), pa.int32(), pa.int32()))], names=names)
        if ends:
            yield pa.RecordBatch.from_arrays([pa.nulls(len(ends), pa.binary()), *(pa.array(c, t) for c, t in zip(zip(*ends), (pa.int64(), pa.int64(), pa.int32(), pa.int32())))], names=names)

    names, full = ["stats", "seq", "block", "first", "last"], timeline.spec.block_ticks
    schema = "stats binary, seq long, block long, first int, last int"
    out = Stats.zero(k, m, pairs)
    held = timeline.held() is not None
    packed = None if held else over_cuts(timeline, cut, count)
    if held or packed is not None:
        rows = gathered(timeline, count, schema).to_pylist() if held else [r for batch in packed.collect() for r in batch.to_pylist()]
        last = {}
        for r in sorted(rows, key=lambda r: (r["stats"] is None, r["seq"] or 0, r["block"] or 0)):
            if r["stats"] is not None:
                out.add(Stats.unpack(r["stats"], k, m, pairs))
                continue
            if r["seq"] in last:
                out.starts[r["first"]] -= 1
                out.moves[last[r["seq"]], r["first"]] += 1
            last[r["seq"]] = r["last"]
        return out
    rows = tick_rows(timeline.ticks).mapInArrow(count, schema).persist()
    for r in rows.filter("stats is not null").select("stats").collect():
        out.add(Stats.unpack(bytes(r["stats"]), k, m, pairs))
    # blocks were counted as if each began a sequence: all but the first of a sequence are entered from the block before
    along = Window.partitionBy("seq").orderBy("block")
    entered = rows.filter("stats is null").select(F.lag("last").over(along).alias("before"), "first").filter("before is not null")
    for r in entered.groupBy("before", "first").agg(F.count("*").alias("n")).collect():
        out.starts[r["first"]] -= r["n"]
        out.moves[r["before"], r["first"]] += r["n"]
    rows.unpersist()
    return out


def _clustered_blocks(timeline: Timeline, k: int, n_segments: int, family: str, seed: int, divergence: str, tree: str) -> StateMachine:
    parent = None
    if family != "independent":
        one = BlockCut(timeline.m, 1, 0, None)  # the whole log as one state
        parent = shared_tree(grouped_stats(timeline, one, np.zeros((1, timeline.m)), "event_kl", True), tree)
    cut = BlockCut(timeline.m, count_ticks(timeline), n_segments, parent)
    models = Models(segment_models(timeline, cut, timeline.held() is not None))
    centres = distributed_centres(models, k, divergence, seed)
    models.unpersist()
    if not len(centres):
        return StateMachine.independent(np.ones(1), np.ones((1, 1)), np.zeros((1, timeline.m)))
    stats = grouped_stats(timeline, cut, centres, divergence, parent is not None)
    stats = stats.only(stats.n > 0)
    return fit_independent(stats) if parent is None else fit_tree(stats, np.tile(parent, (len(stats.n), 1)))


def clustered_machine(
    timeline: Timeline, k: int, n_segments: int | None = None, family: str = "independent", seed: int = 0, strategy: str = "blocked", divergence: str | None = None, tree: str = "global_exact",
    transitions: str = "per_tick",
) -> StateMachine:
    """Bottom-up segments, groups of their models, pooled probabilities; dynamics from the segments' ticks, or ``per_segment``."""
    if transitions not in ("per_tick", "per_segment"):
        raise ValueError(transitions)
    n_segments = n_segments or default_segments(k, count_ticks(timeline))
    divergence = divergence or ("event_kl" if family == "independent" else "tree_kl")
    if strategy == "blocked" and transitions == "per_tick" and not isinstance(timeline, LocalLog):
        return _clustered_blocks(timeline, k, n_segments, family, seed, divergence, tree)
    machine, segments, group = _clustered(timeline, k, n_segments, family, seed, strategy, divergence, tree)
    if transitions == "per_segment":
        machine.init, machine.trans = segment_dynamics(segments, group, machine.k)
    return machine


def _clustered(timeline: Timeline, k: int, n_segments: int, family: str, seed: int, strategy: str, divergence: str, tree: str) -> tuple[StateMachine, Segments, np.ndarray]:
    segments = bottom_up_segments(timeline, n_segments, strategy)
    p = segments.ones / segments.size[:, None]
    if family == "independent":
        group = cluster_models(p, segments.size.astype(float), k, divergence, seed)
        return fit_independent(segment_stats(timeline, segments, group, group.max() + 1, False)), segments, group
    whole = segment_stats(timeline, segments, np.zeros(len(segments), int), 1, True)
    parent = shared_tree(whole, tree)
    p = conditional_models(timeline, segments, parent)
    group = cluster_models(p, segments.size.astype(float), k, divergence, seed)
    stats = segment_stats(timeline, segments, group, group.max() + 1, True)
    return fit_tree(stats, np.tile(parent, (group.max() + 1, 1))), segments, group
