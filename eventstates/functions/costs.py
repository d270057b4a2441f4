"""Description-length bits: scalar formulas, column expressions and the divergences between models."""

from __future__ import annotations

from math import log2

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

CLAMP = 1e-6


def model_bits(k: int, m: int, family: str = "independent") -> float:
    """Bits of the state models: log2 m per number; a tree also names a parent per event type."""
    numbers = m if family == "independent" else 3 * m - 1
    return k * numbers * log2(m) if m > 1 else 0.0


def dynamics_bits(k: int) -> float:
    """Bits of the initial and transition probabilities, log2 K per number."""
    return (k + k * k) * log2(k) if k > 1 else 0.0


def naive_map_bits(n_segments: int, k: int) -> float:
    """Naming the state of each segment without using the dynamics."""
    return n_segments * log2(k) if k > 1 else 0.0


def unit_cost(ticks: int, m: int, segment_tax: bool = False) -> float:
    """Every tick a segment of its own, every event type with its own probability."""
    return ticks * ((m * log2(m) if m > 1 else 0.0) + (log2(ticks) if segment_tax and ticks > 1 else 0.0))


def compression_ratio(total: float, ticks: int, m: int, segment_tax: bool = False) -> float | None:
    unit = unit_cost(ticks, m, segment_tax)
    return total / unit if unit else None


def count_bits(n1, n0):
    """Bits of n1 ones and n0 zeros under their own rate; arrays allowed."""
    n1, n0 = np.asarray(n1, float), np.asarray(n0, float)
    n = n1 + n0
    with np.errstate(divide="ignore", invalid="ignore"):
        a = np.where(n1 > 0, -n1 * np.log2(n1 / n), 0.0)
        b = np.where(n0 > 0, -n0 * np.log2(n0 / n), 0.0)
    return a + b


def event_kl(p, q, clamp: float = CLAMP):
    """Symmetric divergence over occurrence probabilities only."""
    p, q = np.clip(p, clamp, 1 - clamp), np.clip(q, clamp, 1 - clamp)
    return ((p - q) * (np.log2(p) - np.log2(q))).sum(axis=-1)


def bernoulli_kl(p, q, clamp: float = CLAMP):
    """The same with the terms of absence added: a divergence between distributions."""
    p, q = np.clip(p, clamp, 1 - clamp), np.clip(q, clamp, 1 - clamp)
    return event_kl(p, q, clamp) + event_kl(1 - p, 1 - q, clamp)


def tree_kl(p, q, clamp: float = CLAMP):
    """The divergence of models on one tree: over the root's probability and both conditionals of each edge, one row each."""
    return event_kl(p, q, clamp)


DIVERGENCES = {"event_kl": event_kl, "bernoulli_kl": bernoulli_kl, "tree_kl": tree_kl}


def term_bits(n: Column, p: Column) -> Column:
    """-n log2 p, and 0 where n is 0: Spark's log2(0) is null."""
    return F.when(n == 0, F.lit(0.0)).otherwise(-n * F.log2(p))


def count_bits_column(n1: Column, n: Column) -> Column:
    """Bits of n1 ones among n under their own rate."""
    return term_bits(n1, n1 / n) + term_bits(n - n1, (n - n1) / n)


def merge_penalty(n1: Column, c1: Column, n2: Column, c2: Column) -> Column:
    """Growth of the event bits when two neighbours (ticks, counts per type) get one model; never negative."""

    def total(n: Column, c: Column) -> Column:
        return F.aggregate(c, F.lit(0.0), lambda s, x: s + count_bits_column(x, n))

    return total(n1 + n2, F.zip_with(c1, c2, lambda x, y: x + y)) - total(n1, c1) - total(n2, c2)


def model_divergence(p: Column, q: Column, kind: str = "event_kl", clamp: float = CLAMP) -> Column:
    """Symmetric divergence of two models given as arrays of probabilities."""

    def clipped(x: Column) -> Column:
        return F.greatest(F.lit(clamp), F.least(F.lit(1 - clamp), x))

    def term(x: Column, y: Column) -> Column:
        a, b = clipped(x), clipped(y)
        out = (a - b) * (F.log2(a) - F.log2(b))
        return out if kind == "event_kl" else out + ((1 - a) - (1 - b)) * (F.log2(1 - a) - F.log2(1 - b))

    return F.aggregate(F.zip_with(p, q, term), F.lit(0.0), lambda s, x: s + x)
