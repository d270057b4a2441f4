"""How well learned states agree with a truth, and what the states look like."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.machine import StateMachine, expected_dwell
from .decode import Stats


def contingency(path: DataFrame, truth: DataFrame) -> DataFrame:
    """(truth, state, n) over ticks that both have."""
    return path.select("seq_id", "t", "state").join(truth.select("seq_id", "t", "truth"), ["seq_id", "t"]).groupBy("truth", "state").agg(F.count("*").alias("n"))


def best_matching(value: np.ndarray) -> list[tuple[int, int]]:
    """One-to-one pairs (row, column) of greatest total value: shortest augmenting paths over dual prices."""
    cost = -np.asarray(value, float)
    turned = cost.shape[0] > cost.shape[1]
    cost = cost.T if turned else cost
    n, m = cost.shape
    row_price, column_price, owner = np.zeros(n + 1), np.zeros(m + 1), np.zeros(m + 1, int)
    for row in range(1, n + 1):
        owner[0], column = row, 0
        least, via, done = np.full(m + 1, np.inf), np.zeros(m + 1, int), np.zeros(m + 1, bool)
        while owner[column]:
            done[column] = True
            i = owner[column]
            slack = np.r_[np.inf, cost[i - 1] - row_price[i] - column_price[1:]]
            closer = ~done & (slack < least)
            least[closer], via[closer] = slack[closer], column
            following = int(np.where(done, np.inf, least).argmin())
            step = least[following]
            row_price[owner[done]] += step
            column_price[done] -= step
            least[~done] -= step
            column = following
        while column:
            owner[column] = owner[via[column]]
            column = via[column]
    pairs = [(int(owner[j]) - 1, j - 1) for j in range(1, m + 1) if owner[j]]
    return sorted((j, i) if turned else (i, j) for i, j in pairs)


def agreement(table: np.ndarray) -> dict[str, float]:
    """Adjusted Rand index, normalised mutual information and best one-to-one accuracy of a contingency matrix."""
    table = np.asarray(table, float)
    n = table.sum()
    if n < 2:
        return {"ari": 1.0, "nmi": 1.0, "accuracy": 1.0}
    pairs = lambda x: (x * (x - 1) / 2).sum()
    a, b, both, every = pairs(table.sum(1)), pairs(table.sum(0)), pairs(table), n * (n - 1) / 2
    mean, top = a * b / every, (a + b) / 2
    p, q, r = table / n, table.sum(1, keepdims=True) / n, table.sum(0, keepdims=True) / n
    with np.errstate(divide="ignore", invalid="ignore"):
        mutual = np.where(p > 0, p * np.log2(p / (q * r)), 0).sum()
        entropy = [np.where(x > 0, -x * np.log2(x), 0).sum() for x in (q, r)]
    hits = sum(table[i, j] for i, j in best_matching(table))
    return {"ari": float((both - mean) / (top - mean)) if top != mean else 1.0, "nmi": float(mutual / (sum(entropy) / 2)) if sum(entropy) else 1.0, "accuracy": float(hits / n)}


def matrix_of(rows: DataFrame) -> np.ndarray:
    """Contingency rows (truth and state are few) as a matrix."""
    found = rows.collect()
    truth, state = sorted({str(r["truth"]) for r in found}), sorted({r["state"] for r in found})
    out = np.zeros((max(1, len(truth)), max(1, len(state))))
    for r in found:
        out[truth.index(str(r["truth"])), state.index(r["state"])] = r["n"]
    return out


def boundary_f1(segments: DataFrame, truth: DataFrame, slack: int = 1) -> float:
    """F1 of segment starts (seq_id, start_t) within ``slack`` ticks, by an equi-join on shifted starts."""
    found, real = (x.filter("start_t > 1").select("seq_id", "start_t").distinct().persist() for x in (segments, truth))
    near = lambda x: x.select("seq_id", F.explode(F.sequence(F.col("start_t") - slack, F.col("start_t") + slack)).alias("start_t")).distinct()
    n, m = found.count(), real.count()
    if not n or not m:
        return float(n == m)
    precision = found.join(near(real), ["seq_id", "start_t"], "left_semi").count() / n
    recall = real.join(near(found), ["seq_id", "start_t"], "left_semi").count() / m
    found.unpersist()
    real.unpersist()
    return 2 * precision * recall / (precision + recall) if precision + recall else 0.0


def machine_error(found: StateMachine, planted: StateMachine) -> float:
    """Mean absolute difference of all probabilities of events after the best one-to-one matching of states."""
    one, two = (np.hstack([x.if_absent, x.if_present]) for x in (found, planted))
    away = np.abs(one[:, None, :] - two[None, :, :]).mean(axis=2)
    return float(np.mean([away[i, j] for i, j in best_matching(-away)]))


def state_durations(segments: DataFrame) -> DataFrame:
    """Number of visits and quantiles of their lengths per state."""
    return segments.groupBy("state").agg(
        F.count("*").alias("n_segments"), F.sum("len").alias("n_ticks"), F.min("len").alias("min_len"), F.max("len").alias("max_len"), F.percentile("len", F.lit(0.5)).alias("median_len")
    )


def describe_states(machine: StateMachine, stats: Stats, alphabet: list[str], often: float = 0.5, together: float = 0.95, durations: DataFrame | None = None) -> list[dict]:
    """Per state: frequent types, types that come together, share of time, expected stay and likeliest successor.

    With the rows of :func:`state_durations` also the visits and the least, median and greatest length of a visit.
    """
    visits = {r["state"]: (r["n_segments"], r["min_len"], r["median_len"], r["max_len"]) for r in durations.collect()} if durations is not None else {}
    out = []
    dwell = expected_dwell(machine)
    for s in range(machine.k):
        n, ones = stats.n[s], stats.ones[s]
        rate = ones / max(1, n)
        pairs = []
        if stats.both.any():
            both = stats.both[s]
            for i, j in zip(*np.where(np.triu(both, 1) > 0)):
                if both[i, j] >= together * max(ones[i], ones[j]):
                    pairs.append((alphabet[i], alphabet[j]))
        moves = stats.moves[s].copy()
        moves[s] = 0
        out.append(
            {
                "state": s,
                "share": float(n / max(1, stats.n.sum())),
                "frequent": [alphabet[j] for j in np.argsort(-rate, kind="stable") if rate[j] >= often],
                "together": pairs,
                "dwell": float(dwell[s]),
                "next": int(moves.argmax()) if moves.any() else None,
                "visits": visits.get(s),
            }
        )
    return out
