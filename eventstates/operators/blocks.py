"""Ticks as kernels read them: whole blocks, from Arrow batches or from chunks that are packed once.

A kept timeline that is too long for the program is packed: chunks of whole blocks, each the set of its distinct
observations and which one every tick shows. Rounds of learning read these instead of rows, which costs a small part of
what rows do, and chunks are dealt out evenly.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Hashable, Iterable, Iterator
from dataclasses import dataclass
from threading import Lock

import numpy as np
import pyarrow as pa
from pyspark import RDD, StorageLevel
from pyspark.sql import DataFrame

from .timeline import CHUNK, Chunk, Held, Timeline, distinct, new_block, tick_arrays

#: Ticks beside the edge of two blocks that the program looks at, at first, then where these leave it open, and at most.
WIDTHS = (128, 256, 1024)
#: Most bytes of packed ticks beside edges that the program holds.
MOST_EDGES = 1 << 26


def tick_rows(ticks: DataFrame) -> DataFrame:
    return ticks.select("seq_id", "block", "t", "present")


def chunks_of(batches: Iterable[pa.RecordBatch] | Held, m: int) -> Iterator[Chunk]:
    """Whole blocks, some CHUNK ticks at a time or a longer block alone, from batches sorted by sequence, block and tick."""
    if isinstance(batches, Held):
        yield from batches.chunks
        return
    held: list[tuple[np.ndarray, ...]] = []

    def joined(parts: list[tuple[np.ndarray, ...]]) -> Chunk:
        return Chunk.of(*(np.concatenate(x) for x in zip(*parts)))

    for batch in batches:
        if not batch.num_rows:
            continue
        now = tick_arrays(batch, m)
        if held and sum(len(x[0]) for x in held) + len(now[0]) > CHUNK:  # cut at the last block that begins in this batch
            opens = np.flatnonzero(np.r_[held[-1][0][-1] != now[0][0] or held[-1][1][-1] != now[1][0], new_block(now[0], now[1])])
            if len(opens):
                yield joined([*held, tuple(x[: opens[-1]] for x in now)])
                held, now = [], tuple(x[opens[-1] :] for x in now)
        held.append(now)
    if held:
        yield joined(held)


def blocks_of(batches: Iterable[pa.RecordBatch] | Held, m: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(seq_id, block, t, observations) from batches that are sorted by sequence, block and tick."""
    if isinstance(batches, Held):
        yield from batches.blocks
        return
    held: list[tuple[np.ndarray, np.ndarray]] = []
    key = None

    def whole():
        return *key, np.concatenate([t for t, _ in held]), np.concatenate([x for _, x in held])

    for batch in batches:
        if not batch.num_rows:
            continue
        seq, block, t, present = tick_arrays(batch, m)
        cut = np.flatnonzero(new_block(seq, block)) + 1
        for a, b in zip(np.r_[0, cut], np.r_[cut, batch.num_rows], strict=True):
            here = (int(seq[a]), int(block[a]))
            if here != key and held:
                yield whole()
                held = []
            key = here
            held.append((t[a:b], present[a:b]))
    if held:
        yield whole()


def pack(chunk: Chunk) -> bytes:
    one, which = chunk.distinct()
    begin = chunk.t[chunk.first]
    t = begin if np.array_equal(chunk.t, _numbered(begin, chunk.size)) else chunk.t
    return pickle.dumps((chunk.seq, chunk.block, chunk.size, t, np.packbits(chunk.present[one], axis=1), one.astype(np.int32), which.astype(np.int32)), 5)


def unpack(raw: bytes, m: int) -> Chunk:
    seq, block, size, t, patterns, one, which = pickle.loads(raw)
    t = t if len(t) == len(which) else _numbered(t, size)
    present = np.unpackbits(patterns, axis=1, count=m)[which]
    return Chunk(seq, block, np.cumsum(size) - size, t, present, (one.astype(np.int64), which.astype(np.int64)))


def _numbered(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Ticks of blocks without gaps."""
    return np.repeat(begin - (np.cumsum(size) - size), size) + np.arange(size.sum())


class Packed(Held):
    """Packed chunks of a partition: to kernels, another iterable of batches. One chunk is unpacked at a time."""

    def __init__(self, packed: Iterable[bytes], m: int):
        self.packed, self.m = packed, m

    @property
    def chunks(self) -> Iterator[Chunk]:
        return (unpack(raw, self.m) for raw in self.packed)

    @property
    def blocks(self) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        for chunk in self.chunks:
            for seq, block, a, n in zip(chunk.seq.tolist(), chunk.block.tolist(), chunk.first.tolist(), chunk.size.tolist()):
                yield seq, block, chunk.t[a : a + n], chunk.present[a : a + n]


class Marked(Packed):
    """Packed chunks, each with the lengths of the segments that its blocks were cut into."""

    def __init__(self, marked: Iterable[tuple[bytes, list[np.ndarray]]], m: int):
        self.marked, self.m = marked, m

    def cut(self) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray]]:
        for raw, sizes in self.marked:
            for block, size in zip(Packed([raw], self.m).blocks, sizes):
                yield *block, size


@dataclass
class Edges:
    """Ticks beside the edges of neighbouring blocks, as numbers of observations; ``size``: ticks of the block after the edge."""

    between: list[tuple[tuple[int, int], tuple[int, int]]]
    size: np.ndarray
    tail: np.ndarray
    head: np.ndarray
    patterns: np.ndarray
    widths: list[int]


class PackedLog:
    """The packed chunks of a timeline; ``long``: (sequence, block, ticks) of the blocks of sequences that may have several."""

    def __init__(self, timeline: Timeline):
        self.m, self.full, m, full = timeline.m, timeline.spec.block_ticks, timeline.m, timeline.spec.block_ticks

        def packer(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for chunk in chunks_of(batches, m):
                yield pa.RecordBatch.from_arrays([pa.array([pack(chunk)], pa.binary())], names=["chunk"])

        def long_blocks(raw: bytes) -> list[tuple[int, int, int]]:
            seq, block, size = pickle.loads(raw)[:3]
            return [x for x in zip(seq.tolist(), block.tolist(), size.tolist()) if x[1] or x[2] >= full]

        made = tick_rows(timeline.ticks).mapInArrow(packer, "chunk binary").rdd.map(lambda row: bytes(row[0])).persist(StorageLevel.MEMORY_AND_DISK)
        parts = min(made.count(), max(made.getNumPartitions(), made.context.defaultParallelism))
        dealt = made.zipWithIndex().map(lambda x: (x[1], x[0])).partitionBy(max(1, parts), int)
        self.rdd: RDD = dealt.values().persist(StorageLevel.MEMORY_AND_DISK)
        self.long = sorted(self.rdd.flatMap(long_blocks).collect())
        made.unpersist()
        self._edges: Edges | bool | None = None  # False: looked at, and not to be had
        self._marks: dict[Hashable, RDD] = {}
        self._lock = Lock()

    def edges(self) -> Edges | None:
        """The ticks beside edges, if blocks are longer than what is looked at and there are not too many."""
        if self._edges is None:
            between = [(a, b) for a, b in zip(self.long, self.long[1:]) if a[0] == b[0]]
            widths = [w for w in WIDTHS if w <= min((a[2] for a, _ in between), default=0)]
            fits = widths and 2 * len(between) * widths[-1] * -(-self.m // 8) <= MOST_EDGES
            self._edges = self._read_edges(between, widths) if fits else False
        return self._edges or None

    def _read_edges(self, between: list, widths: list[int]) -> Edges:
        m, width, wanted = self.m, widths[-1], {x[:2] for pair in between for x in pair}

        def ends(raw: bytes) -> Iterator[tuple[tuple[int, int], np.ndarray, np.ndarray]]:
            for seq, block, _, present in Packed([raw], m).blocks:
                if (seq, block) in wanted:
                    head = np.zeros((width, m), np.uint8)
                    head[: min(width, len(present))] = present[:width]
                    tail = present[-width:] if len(present) >= width else head
                    yield (seq, block), np.packbits(head, axis=1), np.packbits(tail, axis=1)

        found = {key: (head, tail) for key, head, tail in self.rdd.flatMap(ends).collect()}
        both = np.concatenate([found[a[:2]][1] for a, _ in between] + [found[b[:2]][0] for _, b in between])
        present = np.unpackbits(both, axis=1, count=m)
        first, which = distinct(present)
        tail, head = which.reshape(2, len(between), width)
        return Edges([(a[:2], b[:2]) for a, b in between], np.array([b[2] for _, b in between]), tail, head, present[first], widths)

    def marks(self, key: Hashable, cut: Callable[[int, np.ndarray, np.ndarray], np.ndarray]) -> RDD:
        """Chunks with the lengths of the segments of their blocks, which are cut once for each ``key``; see :class:`Marked`."""
        with self._lock:
            if key not in self._marks:
                m = self.m
                made = self.rdd.map(lambda raw: (raw, [cut(seq, t, present) for seq, _, t, present in Packed([raw], m).blocks]))
                self._marks[key] = made.persist(StorageLevel.MEMORY_AND_DISK)
            return self._marks[key]

    def unpersist(self) -> None:
        for made in (self.rdd, *self._marks.values()):
            made.unpersist()


def packed_of(timeline: Timeline) -> PackedLog | None:
    """The packed form of a timeline that is kept."""
    if timeline.kept and timeline.packed is None and timeline.ticks is not None:
        timeline.packed = PackedLog(timeline)
    return timeline.packed
