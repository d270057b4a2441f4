"""Bottom-up segmentation: merge the two neighbours whose union costs the fewest extra bits.

``exact`` runs one heap over the whole sequence, starting from runs of equal observations (merging equal
neighbours is free, so that start is exact). ``blocked`` lets every block of ticks first come down to twice
its share of the segments, in parallel, and finishes exactly on what is left. ``batched`` merges, round by
round, all pairs cheaper than both neighbouring pairs. The last two are approximations for long logs.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from functools import reduce
from math import ceil
from operator import add

import numpy as np
import pyarrow as pa

from ..functions.costs import count_bits
from ..plans.machine import MICRO
from .blocks import blocks_of
from .decode import gathered
from .timeline import LocalLog, Timeline, count_ticks


@dataclass
class Segments:
    """Neighbouring segments: sequence, first tick, length and counts per type."""

    seq: np.ndarray
    start: np.ndarray
    size: np.ndarray
    ones: np.ndarray

    def __len__(self) -> int:
        return len(self.size)

    def event_bits(self) -> float:
        return float(count_bits(self.ones, self.size[:, None] - self.ones).sum())


def run_segments(seq: int, t: np.ndarray, present: np.ndarray) -> Segments:
    new = np.r_[True, (present[1:] != present[:-1]).any(axis=1)]
    first = np.flatnonzero(new)
    size = np.diff(np.r_[first, len(t)])
    return Segments(np.full(len(first), seq), t[first], size, present[first].astype(np.int64) * size[:, None])


def plain_bits(size: np.ndarray, ones: np.ndarray) -> np.ndarray:
    return count_bits(ones, size[:, None] - ones).sum(axis=1)


def merge_prices(size: np.ndarray, ones: np.ndarray, cost: Callable[[np.ndarray, np.ndarray], np.ndarray] = plain_bits) -> np.ndarray:
    """What the union of each segment with the next one costs beyond both."""
    bits = cost(size, ones)
    return cost(size[1:] + size[:-1], ones[1:] + ones[:-1]) - bits[1:] - bits[:-1]


def heap_merge(segments: Segments, target: int, cost: Callable[[np.ndarray, np.ndarray], np.ndarray] = plain_bits, stop_at_gain: bool = False) -> Segments:
    """Merge down to ``target`` segments, or, with ``stop_at_gain``, while a merge lowers the total.

    ``cost`` prices many segments at once. Ties fall to the leftmost pair; sequences are never joined.
    """
    if cost is plain_bits and not stop_at_gain:
        return merge_down(segments, target)
    n = len(segments)
    size, ones, seq, start = segments.size.copy(), segments.ones.copy(), segments.seq, segments.start
    bits = cost(size, ones) if n else np.empty(0)
    right, left, alive, version = np.arange(1, n + 1), np.arange(-1, n - 1), np.ones(n, bool), np.zeros(n, np.int64)

    def price(a: np.ndarray) -> np.ndarray:
        b = right[a]
        return cost(size[a] + size[b], ones[a] + ones[b]) - bits[a] - bits[b]

    pairs = np.flatnonzero(seq[1:] == seq[:-1]) if n > 1 else np.empty(0, np.int64)
    heap = [(round(float(p), 6), int(start[a]), int(a), 0) for a, p in zip(pairs, merge_prices(size, ones, cost)[pairs] if len(pairs) else [])]
    heapq.heapify(heap)
    left_over = n
    while heap and (stop_at_gain or left_over > target):
        penalty, _, a, seen = heapq.heappop(heap)
        if not alive[a] or version[a] != seen:
            continue
        if stop_at_gain and penalty >= 0:
            break
        b = right[a]
        size[a] += size[b]
        ones[a] += ones[b]
        bits[a] = cost(size[a : a + 1], ones[a : a + 1])[0]
        alive[b] = False
        right[a] = right[b]
        if right[b] < n:
            left[right[b]] = a
        left_over -= 1
        touched = [x for x in (left[a], a) if x >= 0 and right[x] < n and seq[x] == seq[right[x]]]
        for x in (left[a], a):
            if x >= 0:
                version[x] += 1
        if touched:
            for x, p in zip(touched, price(np.array(touched))):
                heapq.heappush(heap, (round(float(p), 6), int(start[x]), int(x), int(version[x])))
    return Segments(seq[alive], start[alive], size[alive], ones[alive])


#: Longest segment whose bits are looked up.
MOST_LISTED = 2_048


def added(x: list[float]) -> float:
    """The sum of a row as numpy rounds it: eight sums side by side, then the rest."""
    n = len(x)
    if n < 8 or n > 128:
        return float(np.add.reduce(x)) if n > 128 else reduce(add, x, 0.0)
    if n == 8:
        return ((x[0] + x[1]) + (x[2] + x[3])) + ((x[4] + x[5]) + (x[6] + x[7]))
    r, whole = x[:8], n - n % 8
    for i in range(8, whole, 8):
        r = list(map(add, r, x[i : i + 8]))
    return reduce(add, x[whole:], ((r[0] + r[1]) + (r[2] + r[3])) + ((r[4] + r[5]) + (r[6] + r[7])))


class ListedBits:
    """The price of :func:`plain_bits` for one segment, to the last digit: bits by length and count are listed once."""

    def __init__(self):
        self.rows: dict[int, list[float]] = {}

    def __call__(self, size: int, ones: list[int]) -> float:
        row = self.rows.get(size)
        if row is None:
            if size > MOST_LISTED:
                return float(plain_bits(np.array([size]), np.array([ones]))[0])
            count = np.arange(size + 1)
            row = self.rows[size] = count_bits(count, size - count).tolist()
        return added([row[x] for x in ones])


def merge_down(segments: Segments, target: int) -> Segments:
    """The merges of :func:`heap_merge` down to ``target`` at the plain price: no arrays of a price or two, and no segment is priced twice."""
    n = len(segments)
    cost = ListedBits()
    bits = plain_bits(segments.size, segments.ones).tolist() if n else []
    size, ones, seq = (x.tolist() for x in (segments.size, segments.ones, segments.seq))
    right, left, alive = [*range(1, n + 1)], [*range(-1, n - 1)], [True] * n
    union: list[tuple[float, list[int]] | None] = [None] * n
    place = np.empty(n, np.int64)  # in order of first ticks, to which ties fall
    place[np.lexsort((np.arange(n), segments.start))] = np.arange(n)
    at, place = np.argsort(place).tolist(), place.tolist()
    # whole micro-bits and the place in one number, which compares faster than a tuple; none where there is no pair
    key = [None if seq[a] != seq[a + 1] else round(round(p, 6) * MICRO) * n + place[a] for a, p in enumerate(merge_prices(segments.size, segments.ones).tolist())] if n > 1 else []
    key.append(None)
    heap = [x for a, x in enumerate(key[:-1]) if seq[a] == seq[a + 1]]
    heapq.heapify(heap)
    left_over = n
    while heap and left_over > target:
        least = heapq.heappop(heap)
        a = at[least % n]
        if key[a] != least:
            continue
        b = right[a]
        size[a] += size[b]
        if union[a] is None:
            both = list(map(add, ones[a], ones[b]))
            union[a] = (cost(size[a], both), both)
        bits[a], ones[a] = union[a]
        alive[b] = False
        union[a] = union[b] = key[a] = key[b] = None
        right[a] = right[b]
        if right[b] < n:
            left[right[b]] = a
        left_over -= 1
        for x in (left[a], a):
            if x >= 0:
                y = right[x]
                if y < n and seq[x] == seq[y]:
                    both = list(map(add, ones[x], ones[y]))
                    price = cost(size[x] + size[y], both)
                    union[x] = (price, both)
                    key[x] = now = round(round(price - bits[x] - bits[y], 6) * MICRO) * n + place[x]
                    heapq.heappush(heap, now)
    kept = np.flatnonzero(alive)
    counts = np.array([ones[a] for a in kept.tolist()], np.int64).reshape(len(kept), segments.ones.shape[1])
    return Segments(segments.seq[kept], segments.start[kept], np.array([size[a] for a in kept.tolist()], np.int64), counts)


def merge_gains(segments: Segments, cost: Callable[[int, np.ndarray], float]) -> Segments:
    """The merges of :func:`heap_merge` with ``stop_at_gain``, at a cost of one segment: no arrays of a price or two, and none is priced twice."""
    n = len(segments)
    size, ones, seq, start = segments.size.tolist(), [*segments.ones], segments.seq.tolist(), segments.start.tolist()
    bits = [cost(k, x) for k, x in zip(size, ones)]
    right, left, alive, version = [*range(1, n + 1)], [*range(-1, n - 1)], np.ones(n, bool), [0] * n
    union: list[tuple[float, np.ndarray] | None] = [None] * n

    def united(a: int, b: int) -> float:
        both = ones[a] + ones[b]
        union[a] = found = (cost(size[a] + size[b], both), both)
        return found[0]

    heap = [(round(united(a, a + 1) - bits[a + 1] - bits[a], 6), start[a], a, 0) for a in range(n - 1) if seq[a] == seq[a + 1]]
    heapq.heapify(heap)
    while heap:
        penalty, _, a, seen = heapq.heappop(heap)
        if version[a] != seen or not alive[a]:
            continue
        if penalty >= 0:
            break
        b = right[a]
        size[a] += size[b]
        bits[a], ones[a] = union[a]
        alive[b], union[a], union[b] = False, None, None
        right[a] = right[b]
        if right[b] < n:
            left[right[b]] = a
        for x in (left[a], a):
            if x >= 0:
                version[x] += 1
                y = right[x]
                if y < n and seq[x] == seq[y]:
                    heapq.heappush(heap, (round(united(x, y) - bits[x] - bits[y], 6), start[x], x, version[x]))
    kept = np.flatnonzero(alive)
    counts = np.array([ones[a] for a in kept.tolist()], np.int64).reshape(len(kept), segments.ones.shape[1])
    return Segments(segments.seq[kept], segments.start[kept], np.array([size[a] for a in kept.tolist()], np.int64), counts)


def batch_merge(segments: Segments, target: int, cost: Callable[[np.ndarray, np.ndarray], np.ndarray] = plain_bits) -> Segments:
    """Rounds that merge every pair cheaper than both pairs beside it, the cheapest first as the target comes near."""
    while len(segments) > target:
        joined = np.where(segments.seq[1:] == segments.seq[:-1], merge_prices(segments.size, segments.ones, cost), np.inf)
        low = (joined < np.r_[np.inf, joined[:-1]]) & (joined <= np.r_[joined[1:], np.inf]) & np.isfinite(joined)
        pick = np.flatnonzero(low)
        if not len(pick):
            break
        pick = np.sort(pick[np.argsort(joined[pick], kind="stable")[: min(len(segments) - target, max(1, len(pick) // 2))]])
        keep = np.ones(len(segments), bool)
        keep[pick + 1] = False
        group = np.cumsum(keep) - 1
        size, ones = np.zeros(keep.sum(), np.int64), np.zeros((keep.sum(), segments.ones.shape[1]), np.int64)
        np.add.at(size, group, segments.size)
        np.add.at(ones, group, segments.ones)
        segments = Segments(segments.seq[keep], segments.start[keep], size, ones)
    return segments


def collect_segments(timeline: Timeline, reduce: Callable[[Segments], Segments] | None = None) -> Segments:
    """Run segments of all blocks, each reduced where it lies before it travels."""
    if isinstance(timeline, LocalLog):
        found = run_segments(0, np.arange(1, len(timeline.present) + 1), timeline.present)
        return reduce(found) if reduce else found
    m = timeline.m

    def pieces(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for seq, _, t, present in blocks_of(batches, m):
            s = run_segments(seq, t, present)
            s = reduce(s) if reduce else s
            yield pa.RecordBatch.from_arrays(
                [pa.array(s.seq), pa.array(s.start), pa.array(s.size), pa.array([x.tobytes() for x in s.ones.astype("<i8")], pa.binary())], names=["seq", "start", "size", "ones"]
            )

    rows = gathered(timeline, pieces, "seq long, start long, size long, ones binary").sort_by([("seq", "ascending"), ("start", "ascending")])
    ones = np.frombuffer(b"".join(rows["ones"].to_pylist()), "<i8").astype(np.int64).reshape(len(rows), m)
    return Segments(*(rows[c].to_numpy().copy() for c in ("seq", "start", "size")), ones)


def bottom_up_segments(timeline: Timeline, n_segments: int, strategy: str = "blocked", most_exact: int = 200_000) -> Segments:
    """``n_segments`` segments. ``exact`` refuses logs of more than ``most_exact`` runs; the others scale with the blocks."""
    if strategy == "exact":
        if count_ticks(timeline) > most_exact:
            raise ValueError("too many ticks for one heap; use blocked")
        return heap_merge(collect_segments(timeline), n_segments)
    merge, ticks = heap_merge if strategy == "blocked" else batch_merge, max(1, count_ticks(timeline))

    def down(s: Segments) -> Segments:
        return merge(s, 1 + ceil(2 * n_segments * int(s.size.sum()) / ticks))

    return merge(collect_segments(timeline, down), n_segments)


def default_segments(k: int, ticks: int) -> int:
    return min(ticks, max(4 * k, ticks // 50))
