"""The piecewise baseline: intervals with local models in which groups of event types share one probability."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from functools import lru_cache
from math import log2
from operator import add

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.costs import count_bits
from .cluster import cluster_models
from .segment import Segments, collect_segments, heap_merge, merge_gains
from .timeline import LocalLog, Timeline, count_ticks


@dataclass(frozen=True)
class PiecewiseCost:
    """Bits of a segment besides its events: its boundary, the order of types, and two numbers per group.

    The baseline's own formula is not printed where it is compared with; this is a reading of it, and all three
    parts can be switched off.
    """

    ticks: int
    m: int
    boundary: bool = True
    ordering: bool = True
    per_group: float = 2.0

    @property
    def group_bits(self) -> float:
        return self.per_group * (log2(self.m) if self.m > 1 else 0.0)

    @property
    def fixed_bits(self) -> float:
        return (log2(self.ticks) if self.boundary and self.ticks > 1 else 0.0) + (self.m * log2(self.m) if self.ordering and self.m > 1 else 0.0)


def _own_bits(n1: int, n: int) -> float:
    n0 = n - n1
    return -n1 * log2(n1 / n) - n0 * log2(n0 / n) if n1 and n0 else 0.0


@lru_cache(1 << 17)
def _greedy_sizes(size: int, ones: bytes, group_bits: float) -> tuple[float, tuple[int, ...]]:
    """Price and sizes of the groups of types in order of frequency (packed). Plain numbers: few types make arrays slow."""
    types = Counter(np.frombuffer(ones, np.int64).tolist())
    count = [*types.values()]
    n1, n = [one * c for one, c in types.items()], [size * c for c in count]
    bits = [_own_bits(x, y) for x, y in zip(n1, n)]
    union = [_own_bits(x, y) for x, y in zip(map(add, n1, n1[1:]), map(add, n, n[1:]))]
    extra = [u - b - a for u, b, a in zip(union, bits[1:], bits)]
    while extra:
        least = min(extra)
        if least >= group_bits:
            break
        k = extra.index(least)
        n1[k] += n1.pop(k + 1)
        n[k] += n.pop(k + 1)
        count[k] += count.pop(k + 1)
        bits[k] = union.pop(k)
        del bits[k + 1], extra[k]
        if k:
            union[k - 1] = _own_bits(n1[k - 1] + n1[k], n[k - 1] + n[k])
            extra[k - 1] = union[k - 1] - bits[k] - bits[k - 1]
        if k < len(union):
            union[k] = _own_bits(n1[k] + n1[k + 1], n[k] + n[k + 1])
            extra[k] = union[k] - bits[k + 1] - bits[k]
    return sum(bits) + group_bits * len(bits), tuple(count)


def _in_order(ones: np.ndarray) -> bytes:
    return np.sort(ones).astype(np.int64, copy=False).tobytes()


def group_greedy(size: int, ones: np.ndarray, group_bits: float) -> tuple[float, list[list[int]]]:
    """Types in order of frequency; neighbouring groups merge while the shared rate costs less than it saves."""
    order = np.argsort(ones, kind="stable")
    bits, count = _greedy_sizes(int(size), _in_order(ones), group_bits)
    ends = np.cumsum(count).tolist()
    return bits, [order[b - c : b].tolist() for b, c in zip(ends, count)]


def group_dp(size: int, ones: np.ndarray, group_bits: float) -> tuple[float, list[list[int]]]:
    """The best cut of the types, ordered by frequency, into groups."""
    order = np.argsort(ones, kind="stable")
    m, total = len(order), np.r_[0, np.cumsum(ones[order])].astype(float)
    best, back = np.r_[0.0, np.full(m, np.inf)], np.zeros(m + 1, int)
    for j in range(1, m + 1):
        i = np.arange(j)
        n1, n = total[j] - total[i], (j - i) * float(size)
        price = best[i] + count_bits(n1, n - n1) + group_bits
        back[j], best[j] = int(price.argmin()), price.min()
    groups, j = [], m
    while j:
        groups.append(order[back[j] : j].tolist())
        j = back[j]
    return float(best[m]), groups[::-1]


GROUPINGS = {"greedy": group_greedy, "dp": group_dp}


@dataclass
class PiecewiseResult:
    segments: Segments
    groups: list[list[list[int]]]
    total: float

    @property
    def n_segments(self) -> int:
        return len(self.segments)


def one_cost(cost: PiecewiseCost):
    """The greedy price of one segment."""
    fixed, group_bits = cost.fixed_bits, cost.group_bits
    return lambda size, ones: fixed + _greedy_sizes(size, _in_order(ones), group_bits)[0]


def local_cost(cost: PiecewiseCost, grouping: str):
    def price(size: np.ndarray, ones: np.ndarray) -> np.ndarray:
        if grouping == "greedy":  # depends on the counts in their order alone, and the same few come again and again
            one = one_cost(cost)
            return np.array([one(n, x) for n, x in zip(size.tolist(), ones)])
        return np.array([cost.fixed_bits + GROUPINGS[grouping](int(n), x, cost.group_bits)[0] for n, x in zip(size, ones)])

    return price


def piecewise_summary(timeline: Timeline, segmentation: str = "greedy", grouping: str = "greedy", cost: PiecewiseCost | None = None, most_dp: int = 5_000) -> PiecewiseResult:
    """Cut the timeline so that the sum of local descriptions is least: greedily, or exactly by dynamic programming.

    Blocks of ticks first merge on their own at the same price, as long as a merge lowers the total; what is left, however
    much, is one heap. ``dp`` is for timelines of up to ``most_dp`` ticks.
    """
    ticks = count_ticks(timeline)
    cost = cost or PiecewiseCost(ticks, timeline.m)
    price = local_cost(cost, grouping)
    if segmentation == "dp":
        if ticks > most_dp:
            raise ValueError("too many ticks for dynamic programming")
        return _dp(collect_segments(timeline), price, grouping, cost)

    def down(s: Segments) -> Segments:
        return merge_gains(s, one_cost(cost)) if grouping == "greedy" else heap_merge(s, 1, price, stop_at_gain=True)

    found = down(collect_segments(timeline, down))
    return _result(found, price, grouping, cost)


def _result(segments: Segments, price, grouping: str, cost: PiecewiseCost) -> PiecewiseResult:
    groups = [GROUPINGS[grouping](int(n), x, cost.group_bits)[1] for n, x in zip(segments.size, segments.ones)]
    return PiecewiseResult(segments, groups, float(price(segments.size, segments.ones).sum()) if len(segments) else 0.0)


def _dp(runs: Segments, price, grouping: str, cost: PiecewiseCost) -> PiecewiseResult:
    """Cuts between ticks; inside a run of equal ticks no cut can pay, so runs are the units."""
    n = len(runs)
    size, ones = np.r_[0, np.cumsum(runs.size)], np.vstack([np.zeros((1, runs.ones.shape[1]), np.int64), np.cumsum(runs.ones, axis=0)])
    best, back = np.r_[0.0, np.full(n, np.inf)], np.zeros(n + 1, int)
    for j in range(1, n + 1):
        i = np.flatnonzero(runs.seq[:j] == runs.seq[j - 1])
        total = best[i] + price(size[j] - size[i], ones[j] - ones[i])
        back[j], best[j] = int(i[total.argmin()]), total.min()
    cuts, j = [], n
    while j:
        cuts.append((back[j], j))
        j = back[j]
    a, b = np.array(cuts[::-1]).T
    return _result(Segments(runs.seq[a], runs.start[a], size[b] - size[a], ones[b] - ones[a]), price, grouping, cost)


def piecewise_then_cluster(result: PiecewiseResult, k: int, divergence: str = "event_kl", seed: int = 0) -> np.ndarray:
    """Groups of the local models, found afterwards: an ablation, not the method."""
    s = result.segments
    return cluster_models(s.ones / s.size[:, None], s.size.astype(float), k, divergence, seed)


def pair_episodes(events: DataFrame, width: int) -> DataFrame:
    """How often type b follows type a within ``width`` ticks of the same sequence: the many-local-patterns view.

    Events of a (seq_id, t, event) table meet in windows of two widths, so no pair of the log is looked at twice.
    """
    first = events.select("seq_id", F.col("t").alias("ta"), F.col("event").alias("a"), F.floor(F.col("t") / width).alias("w"))
    both = events.select("seq_id", F.col("t").alias("tb"), F.col("event").alias("b"), F.explode(F.array(F.floor(F.col("t") / width), F.floor(F.col("t") / width) - 1)).alias("w"))
    near = first.join(both, ["seq_id", "w"]).filter((F.col("tb") > F.col("ta")) & (F.col("tb") - F.col("ta") <= width))
    return near.groupBy("a", "b").agg(F.count("*").alias("n"))

