"""Timelines: from timestamped events to numbered ticks with the set of event types present.

Ticks are numbered without a window over a whole sequence: bins are counted inside slices of fixed
width and shifted by the totals of the slices before. The result is partitioned by sequence and block,
the unit that decoding works on; after that one shuffle only statistics move.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SLICE = 65_536
MAX_TYPES = 10_000
#: Most ticks, and most cells of their 0/1 matrix, of a kept timeline that the program also holds.
MOST_HELD, MOST_CELLS = 200_000, 1 << 25
#: Ticks of whole blocks that kernels look at together.
CHUNK = 50_000


@dataclass(frozen=True)
class TimelineSpec:
    """``compact``: only bins with events, renumbered; ``binned``: all bins between the first and the last.

    ``width`` is the bin width in microseconds for timestamps, in units for whole numbers. ``origin`` fixes where
    bins begin. ``whole_span`` bins run over the span of the whole log instead of each sequence's own.
    """

    mode: str = "binned"
    width: int = 3_600_000_000
    origin: str = "1970-01-01 00:00:00"
    block_ticks: int = 100_000
    whole_span: bool = True


def distinct(present: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A tick of each distinct observation, and which one each tick shows."""
    packed = np.packbits(present, axis=1)
    if packed.shape[1] <= 8:  # whole numbers sort much faster than strings of bytes
        wide = np.zeros((len(packed), 8), np.uint8)
        wide[:, : packed.shape[1]] = packed
        seen = wide.view(np.uint64).ravel()
    else:
        seen = packed.view(np.dtype((np.void, packed.shape[1]))).ravel()
    _, first, which = np.unique(seen, return_index=True, return_inverse=True)
    return first, which


@dataclass
class Chunk:
    """Whole blocks, one after the other: sequence, block and first row of each, and their ticks and observations."""

    seq: np.ndarray
    block: np.ndarray
    first: np.ndarray
    t: np.ndarray
    present: np.ndarray
    _distinct: tuple[np.ndarray, np.ndarray] | None = None

    @classmethod
    def of(cls, seq: np.ndarray, block: np.ndarray, t: np.ndarray, present: np.ndarray) -> Chunk:
        first = np.flatnonzero(np.r_[True, new_block(seq, block)]) if len(seq) else np.empty(0, np.int64)
        return cls(seq[first], block[first], first, t, present)

    @property
    def size(self) -> np.ndarray:
        return np.diff(np.r_[self.first, len(self.t)])

    def distinct(self) -> tuple[np.ndarray, np.ndarray]:
        if self._distinct is None:
            self._distinct = distinct(self.present)
        return self._distinct


def new_block(seq: np.ndarray, block: np.ndarray) -> np.ndarray:
    return (seq[1:] != seq[:-1]) | (block[1:] != block[:-1])


class Held:
    """Ticks that the program holds: to kernels, another iterable of batches."""

    def __init__(self, seq: np.ndarray, block: np.ndarray, t: np.ndarray, present: np.ndarray):
        cut = np.flatnonzero(np.r_[True, new_block(seq, block)]) if len(seq) else np.empty(0, np.int64)
        parts = [slice(int(a), int(b)) for a, b in zip(cut, np.r_[cut[1:], len(seq)])]
        self.blocks = [(int(seq[p.start]), int(block[p.start]), t[p], present[p]) for p in parts]
        _, some = np.unique(cut // CHUNK, return_index=True)
        edges = [int(cut[i]) for i in some] + [len(seq)]
        self.chunks = [Chunk.of(seq[a:b], block[a:b], t[a:b], present[a:b]) for a, b in zip(edges, edges[1:])]


@dataclass
class Timeline:
    """``ticks``: seq_id, block, t (from 1), present (sorted type numbers)."""

    ticks: DataFrame
    alphabet: list[str]
    spec: TimelineSpec
    kept: bool = False
    _held: Held | bool | None = None  # False: looked at and too long
    packed: object | None = None  # what rounds read of a longer one, see blocks.py

    @property
    def m(self) -> int:
        return len(self.alphabet)

    def held(self) -> Held | None:
        """Every tick, if the timeline is kept and short: a round over it takes less time than starting a job."""
        if self.kept and self._held is None:
            self._held = False
            if self.ticks.count() <= min(MOST_HELD, MOST_CELLS // max(1, self.m)):
                table = self.ticks.select("seq_id", "block", "t", "present").toArrow().sort_by([(c, "ascending") for c in ("seq_id", "block", "t")])
                batches = table.combine_chunks().to_batches()
                self._held = Held(*tick_arrays(batches[0] if batches else None, self.m))
        return self._held or None

    def persist(self) -> Timeline:
        """Hash-partitioned by block, sorted by tick and cached: every round of learning starts here without a shuffle."""
        self.ticks = self.ticks.repartition("seq_id", "block").sortWithinPartitions("seq_id", "block", "t").persist()
        self.kept, self._held, self.packed = True, None, None
        return self

    def unpersist(self) -> None:
        self.ticks.unpersist()
        if self.packed is not None:
            self.packed.unpersist()
        self.kept, self._held, self.packed = False, None, None


def tick_arrays(batch, m: int) -> tuple[np.ndarray, ...]:
    """Columns (seq_id, block, t, present) of a record batch as arrays, observations as rows of a 0/1 matrix."""
    if batch is None:
        return *(np.empty(0, np.int64) for _ in range(3)), np.empty((0, m), np.uint8)
    seq, block, t = (batch.column(k).to_numpy() for k in range(3))
    lists = batch.column(3)
    present = np.zeros((batch.num_rows, m), np.uint8)
    present[np.repeat(np.arange(batch.num_rows), np.diff(lists.offsets.to_numpy())), lists.flatten().to_numpy()] = 1
    return seq, block, t, present


@dataclass
class LocalLog:
    """One short sequence as a 0/1 matrix: what a single task of a parameter sweep learns from."""

    present: np.ndarray
    alphabet: list[str]

    @property
    def m(self) -> int:
        return self.present.shape[1]


def to_local(timeline: Timeline, most_ticks: int = 200_000) -> LocalLog:
    """A short timeline of one sequence as a matrix, for tasks that learn from it as a whole; longer ones are refused."""
    rows = timeline.ticks.select("t", "present").limit(most_ticks + 1).collect()
    if len(rows) > most_ticks:
        raise ValueError("too many ticks for one task")
    present = np.zeros((len(rows), timeline.m), np.uint8)
    for k, r in enumerate(sorted(rows)):
        present[k, r["present"]] = 1
    return LocalLog(present, timeline.alphabet)


def count_ticks(timeline: Timeline | LocalLog) -> int:
    if isinstance(timeline, LocalLog):
        return len(timeline.present)
    held = timeline.held()
    return sum(len(t) for _, _, t, _ in held.blocks) if held else timeline.ticks.count()


def alphabet_of(events: DataFrame, limit: int = MAX_TYPES) -> list[str]:
    """Event types by name. The alphabet is fixed for a run and its size is checked."""
    found = [r[0] for r in events.select("event").filter(F.col("event").isNotNull()).distinct().limit(limit + 1).collect()]
    if len(found) > limit:
        raise ValueError(f"more than {limit} event types")
    return sorted(found)


def alphabet_frame(spark, alphabet: list[str]) -> DataFrame:
    return spark.createDataFrame([(k, e) for k, e in enumerate(alphabet)], "event_idx int, event string")


def bin_of(ts: Column, spec: TimelineSpec) -> Column:
    return F.floor(F.timestamp_diff("MICROSECOND", F.lit(spec.origin).cast("timestamp_ntz"), ts.cast("timestamp_ntz")) / F.lit(spec.width)).cast("long")


def presence(events: DataFrame, alphabet: list[str], spec: TimelineSpec) -> DataFrame:
    """(seq_id, bin, present): types of each bin that has any; unknown and null types are left out. Up to 63 types are gathered as bits of a number."""
    kind = dict(events.dtypes)["ts"]
    at = F.floor(F.col("ts") / F.lit(spec.width)).cast("long") if kind in ("bigint", "int") else bin_of(F.col("ts"), spec)
    known = events.join(F.broadcast(alphabet_frame(events.sparkSession, alphabet)), "event")
    rows = known.select("seq_id", at.alias("bin"), "event_idx")
    if not 0 < len(alphabet) < 64:
        return rows.groupBy("seq_id", "bin").agg(F.sort_array(F.collect_set("event_idx")).alias("present"))
    bits = rows.groupBy("seq_id", "bin").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("event_idx"))).alias("_bits"))
    kinds = F.array(*[F.lit(j) for j in range(len(alphabet))])
    return bits.select("seq_id", "bin", F.filter(kinds, lambda j: F.getbit("_bits", j) == 1).alias("present"))


def number_bins(bins: DataFrame) -> DataFrame:
    """Add ``t``, the rank of the bin in its sequence, by counts per slice of the bin axis."""
    sliced = bins.withColumn("_slice", F.floor(F.col("bin") / SLICE))
    ahead = Window.partitionBy("seq_id").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    offset = sliced.groupBy("seq_id", "_slice").agg(F.count("*").alias("n")).select("seq_id", "_slice", F.coalesce(F.sum("n").over(ahead), F.lit(0)).alias("_before"))
    rank = F.row_number().over(Window.partitionBy("seq_id", "_slice").orderBy("bin"))
    return sliced.withColumn("_rank", rank).join(offset, ["seq_id", "_slice"]).withColumn("t", F.col("_before") + F.col("_rank")).drop("_slice", "_rank", "_before")


def dense_bins(bins: DataFrame, spec: TimelineSpec) -> DataFrame:
    """All bins of the span with ``t`` from 1; empty ones have an empty set. The span is unrolled block by block."""
    span = bins.groupBy("seq_id").agg(F.min("bin").alias("lo"), F.max("bin").alias("hi"))
    if spec.whole_span:
        lo, hi = bins.agg(F.min("bin"), F.max("bin")).first()
        span = span.select("seq_id", F.lit(lo).cast("long").alias("lo"), F.lit(hi).cast("long").alias("hi")) if lo is not None else span
    size = F.lit(spec.block_ticks)
    blocks = span.withColumn("b", F.explode(F.sequence(F.lit(0), F.floor((F.col("hi") - F.col("lo")) / size)))).repartition("seq_id", "b")
    first = F.col("lo") + F.col("b") * size
    grid = blocks.select("seq_id", "lo", F.explode(F.sequence(first, F.least(first + size - 1, F.col("hi")))).alias("bin"))
    empty = F.array().cast("array<int>")
    return grid.join(bins, ["seq_id", "bin"], "left").select("seq_id", "bin", F.coalesce("present", empty).alias("present"), (F.col("bin") - F.col("lo") + 1).alias("t"))


def build_timeline(events: DataFrame, spec: TimelineSpec, alphabet: list[str] | None = None, once: bool = False) -> Timeline:
    """Events (seq_id, ts, event) -> ticks. ``ts`` is a timestamp or a whole number.

    ``once``: the timeline comes kept and made, and what makes its events runs only once.
    """
    alphabet = alphabet if alphabet is not None else alphabet_of(events)
    bins = presence(events.filter(F.col("ts").isNotNull()), alphabet, spec)
    bins = bins.persist() if once else bins
    numbered = number_bins(bins) if spec.mode == "compact" else dense_bins(bins, spec)
    block = F.floor((F.col("t") - 1) / F.lit(spec.block_ticks))
    line = Timeline(numbered.select("seq_id", block.alias("block"), "t", "present", "bin"), alphabet, spec)
    if once:
        line.persist().ticks.count()
        bins.unpersist()
    return line


def whole_timeline(bins: DataFrame, alphabet: list[str], spec: TimelineSpec) -> Timeline:
    """The kept binned timeline of one sequence from (bin, present) that has every bin once, those without a type too.

    Rows before the first type and after the last one are left out. What makes the bins runs once.
    """
    bins = bins.persist()
    lo, hi = bins.filter(F.size("present") > 0).agg(F.min("bin"), F.max("bin")).first()
    t = F.col("bin") - F.lit(lo).cast("long") + 1
    block = F.floor((t - 1) / F.lit(spec.block_ticks))
    inside = bins.filter(F.col("bin").between(F.lit(lo).cast("long"), F.lit(hi).cast("long")))
    line = Timeline(inside.select(F.lit(0).cast("long").alias("seq_id"), block.alias("block"), t.alias("t"), "present", "bin"), alphabet, spec).persist()
    line.ticks.count()
    bins.unpersist()
    return line


def pattern_dictionary(ticks: DataFrame) -> DataFrame:
    """Distinct observations and how many ticks show them."""
    return ticks.groupBy("present").agg(F.count("*").alias("n_ticks"))


def runs(ticks: DataFrame) -> DataFrame:
    """(seq_id, start_t, len, present): runs of equal observations, by block and then across block edges."""
    within = Window.partitionBy("seq_id", "block").orderBy("t")
    fresh = F.when(F.lag("present").over(within).eqNullSafe(F.col("present")), 0).otherwise(1)
    marked = ticks.withColumn("_new", fresh).withColumn("_run", F.sum("_new").over(within.rowsBetween(Window.unboundedPreceding, 0)))
    pieces = marked.groupBy("seq_id", "block", "_run").agg(F.min("t").alias("start_t"), F.count("*").alias("len"), F.first("present").alias("present"))
    return merge_pieces(pieces, "present").drop("no")


def merge_pieces(pieces: DataFrame, value: str) -> DataFrame:
    """Runs inside blocks (seq_id, block, _run from 1, start_t, len, value) -> (seq_id, no, start_t, len, value), joined across block edges.

    Only a row per block passes the window of a sequence: how many runs it has, and whether its first one goes on from
    the block before. Runs are numbered by these counts, and only first and last runs of blocks are grouped.
    """
    ends = pieces.groupBy("seq_id", "block").agg(F.max("_run").alias("_runs"), F.min_by(value, "_run").alias("_first"), F.max_by(value, "_run").alias("_last"))
    along = Window.partitionBy("seq_id").orderBy("block")
    goes_on = F.coalesce(F.lag("_last").over(along) == F.col("_first"), F.lit(False)).cast("long")
    ends = ends.select("seq_id", "block", "_runs", goes_on.alias("_on"))
    before = F.coalesce(F.sum(F.col("_runs") - F.col("_on")).over(along.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    numbered = pieces.join(ends.withColumn("_before", before), ["seq_id", "block"]).withColumn("no", F.col("_before") + F.col("_run") - F.col("_on"))
    edge = (F.col("_run") == 1) | (F.col("_run") == F.col("_runs"))
    joined = numbered.filter(edge).groupBy("seq_id", "no").agg(F.min("start_t").alias("start_t"), F.sum("len").alias("len"), F.first(value).alias(value))
    return numbered.filter(~edge).select("seq_id", "no", "start_t", "len", value).unionByName(joined)


def presence_vector(present: Column, m: int) -> Column:
    """0/1 array of length m from the sorted type numbers."""
    return F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda j: F.array_contains(present, j.cast("int")).cast("int"))
