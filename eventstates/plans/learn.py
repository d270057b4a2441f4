"""Learning: the best path for the machine, then the best machine for the path, until neither changes."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np

from ..functions import costs
from ..operators.cluster import clustered_machine
from ..operators.decode import Stats, is_long, path_stats
from ..operators.fit import fit_independent, fit_tree, update_machine
from ..operators.timeline import Timeline
from .machine import StateMachine, random_machine


@dataclass(frozen=True)
class LearnOptions:
    max_rounds: int = 50
    tol_bits: float = 1e-6
    dynamics: str = "occupancy"
    floor: float = 0.0
    tree: str = "greedy"
    ties: str = "strict"


@dataclass
class LearnResult:
    machine: StateMachine
    stats: Stats
    trace: list[float] = field(default_factory=list)
    rounds: int = 0
    converged: bool = False  # the stop test was met, not the cap on rounds
    seconds: list[float] = field(default_factory=list)
    numbers: np.ndarray | None = None  # of the states left, as the start numbered them

    @property
    def n_states(self) -> int:
        return self.machine.k

    def ledger(self, include_dynamics: bool = True) -> dict[str, float]:
        m, k = self.machine.m, self.machine.k
        out = {
            "model": costs.model_bits(k, m, self.machine.family),
            "events": self.stats.event_bits(self.machine),
            "switches": self.stats.switch_bits(self.machine),
            "stays": self.stats.stay_bits(self.machine),
            "dynamics": costs.dynamics_bits(k) if include_dynamics else 0.0,
        }
        out["objective"] = out["events"] + out["switches"] + out["stays"]
        out["total"] = out["objective"] + out["model"] + out["dynamics"]
        return out

    def ratio(self, **options) -> float | None:
        return costs.compression_ratio(self.ledger(**options)["total"], self.stats.ticks, self.machine.m)


def learn(timeline: Timeline, machine: StateMachine, options: LearnOptions | None = None) -> LearnResult:
    """Alternate decoding and fitting. Two jobs per round over the cached ticks (four where sequences have several blocks)."""
    options = options or LearnOptions()
    pairs = machine.family != "independent"
    long = is_long(timeline)
    result = LearnResult(machine, Stats.zero(machine.k, machine.m, pairs), numbers=np.arange(machine.k))
    mark = None
    for _ in range(options.max_rounds):
        began = time.perf_counter()
        stats = path_stats(timeline, result.machine, pairs, long)
        result.trace.append(stats.objective(result.machine))
        used = stats.n > 0
        if not used.any():
            result.stats, result.converged = stats, True
            return result
        now = (stats.mark, stats.ticks)
        stats, before = stats.only(used), result.machine.keep_states(used)
        after = update_machine(stats, before, options.dynamics, options.floor, options.tree, options.ties)
        result.trace.append(stats.objective(after))
        result.rounds += 1
        result.seconds.append(time.perf_counter() - began)
        settled = now == mark and used.all() or after.same(result.machine)
        gained = result.trace[-3] - result.trace[-1] if len(result.trace) > 2 else np.inf
        result.machine, result.stats, mark, result.numbers = after, stats, now, result.numbers[used]
        if settled or 0 <= gained < options.tol_bits:
            result.converged = True
            break
    return result


def merge_states(result: LearnResult, timeline: Timeline, options: LearnOptions | None = None) -> LearnResult:
    """After learning: unite the pair of states that lowers the total bits most, learn again, until none does.

    Candidates are judged by counts alone; ticks are read only to learn anew after a merge.
    """
    options = options or LearnOptions()
    while result.machine.k > 1:
        total, best = result.ledger()["total"], None
        for a in range(result.machine.k):
            for b in range(a + 1, result.machine.k):
                stats = _united(result.stats, a, b)
                machine = _refit(stats, result.machine, a, b, options)
                gain = total - LearnResult(machine, stats).ledger()["total"]
                if gain > 1e-6 and (best is None or gain > best[0]):
                    best = (gain, machine)
        if best is None:
            return result
        again = learn(timeline, best[1], options)
        if again.ledger()["total"] >= total:
            return result
        again.rounds += result.rounds
        result = again
    return result


def _united(stats: Stats, a: int, b: int) -> Stats:
    to = np.arange(len(stats.n))
    to[b] = a
    keep = np.arange(len(stats.n)) != b
    out = Stats(*(x.copy() for x in stats.arrays()))
    for x in (out.n, out.ones, out.both, out.starts):
        if len(x):
            x[a] += x[b]
    out.moves[a] += out.moves[b]
    out.moves[:, a] += out.moves[:, b]
    return out.only(keep)


def _refit(stats: Stats, machine: StateMachine, a: int, b: int, options: LearnOptions) -> StateMachine:
    if machine.family == "independent":
        return fit_independent(stats, options.dynamics, options.floor)
    keep = np.arange(machine.k) != b
    return fit_tree(stats, machine.parent[keep], options.dynamics, options.floor)


def summarize(timeline: Timeline, k: int, family: str = "independent", start: str = "random", seed: int = 0, options: LearnOptions | None = None, sticky: float = 0.0, n_segments: int | None = None) -> LearnResult:
    """The four combinations of model family (independent, tree) and start (random, clustered)."""
    if start == "random":
        machine = random_machine(k, timeline.m, family, seed, sticky)
    elif start == "clustered":
        machine = clustered_machine(timeline, k, n_segments, family, seed)
    else:
        raise ValueError(start)
    return learn(timeline, machine, options)


#: name -> (family, start)
PRESETS = {"random_independent": ("independent", "random"), "clustered_independent": ("independent", "clustered"), "random_tree": ("tree", "random"), "clustered_tree": ("tree", "clustered")}
