"""Machines from counts: occurrence probabilities, dynamics, and per-state dependency trees."""

from __future__ import annotations

import numpy as np

from ..functions.costs import count_bits
from ..plans.machine import StateMachine
from .decode import Stats


def _ratio(a: np.ndarray, b: np.ndarray, instead) -> np.ndarray:
    return np.divide(a, b, out=np.broadcast_to(np.asarray(instead, float), np.broadcast(a, b).shape).copy(), where=np.asarray(b) > 0)


def fit_dynamics(stats: Stats, mode: str = "occupancy") -> tuple[np.ndarray, np.ndarray]:
    """``occupancy``: shares of all ticks of a state; ``exact``: shares of sequence starts and of departures."""
    if mode == "occupancy":
        return _ratio(stats.n, stats.n.sum(), 0), _ratio(stats.moves, stats.n[:, None], 0)
    if mode != "exact":
        raise ValueError(mode)
    return _ratio(stats.starts, stats.starts.sum(), 0), _ratio(stats.moves, stats.moves.sum(axis=1, keepdims=True), 0)


def _clamped(p: np.ndarray, floor: float) -> np.ndarray:
    return np.clip(p, floor, 1 - floor) if floor else p


def fit_independent(stats: Stats, dynamics: str = "occupancy", floor: float = 0.0) -> StateMachine:
    return StateMachine.independent(*fit_dynamics(stats, dynamics), _clamped(_ratio(stats.ones, stats.n[:, None], 0), floor))


def pair_conditionals(n: int, ones: np.ndarray, both: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Probability of each type (column) where another one (row) is present, and where it is absent.

    Where a condition never held it is the marginal, which costs nothing.
    """
    up, marginal = ones[:, None], _ratio(ones, np.asarray(n), 0)[None, :]
    return _ratio(both, up, marginal), _ratio(ones[None, :] - both, n - up, marginal)


def fit_tree(stats: Stats, parent: np.ndarray, dynamics: str = "occupancy", floor: float = 0.0) -> StateMachine:
    """Conditionals of given trees."""
    init, trans = fit_dynamics(stats, dynamics)
    p = _ratio(stats.ones, stats.n[:, None], 0)
    if_present, if_absent, child = p.copy(), p.copy(), np.arange(parent.shape[1])
    for s in range(len(parent)):
        present, absent = pair_conditionals(int(stats.n[s]), stats.ones[s], stats.both[s])
        up, has = np.maximum(parent[s], 0), parent[s] >= 0
        if_present[s], if_absent[s] = np.where(has, present[up, child], p[s]), np.where(has, absent[up, child], p[s])
    return StateMachine(init, trans, parent, _clamped(if_present, floor), _clamped(if_absent, floor), "tree")


def tree_weights(n: int, ones: np.ndarray, both: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Log2 weights of each type as root, and of each edge (parent row, child column)."""
    root = -count_bits(ones, n - ones)
    up = ones[:, None]
    edge = -(count_bits(both, up - both) + count_bits(ones[None, :] - both, n - up - ones[None, :] + both))
    np.fill_diagonal(edge, -np.inf)
    return root, edge


def tree_weight(parent: np.ndarray, root: np.ndarray, edge: np.ndarray) -> float:
    child = np.arange(len(parent))
    return float(np.where(parent < 0, root, edge[np.maximum(parent, 0), child]).sum())


def post_order(parent: np.ndarray) -> list[int]:
    """Children before parents, lower numbers first."""
    children: list[list[int]] = [[] for _ in parent]
    for j, p in enumerate(parent):
        if p >= 0:
            children[p].append(j)
    out, stack = [], [int(np.flatnonzero(parent < 0)[0])]
    while stack:  # parents first, later children first; reversed below
        j = stack.pop()
        out.append(j)
        stack.extend(children[j])
    return out[::-1]


def root_gains(parent: np.ndarray, root: np.ndarray, edge: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Types other than the root, and what the tree's weight gains if each became the root with the old root under it."""
    old = int(np.flatnonzero(parent < 0)[0])
    others = np.array([j for j in range(len(parent)) if j != old], int)
    return others, root[others] + edge[others, old] - root[old] - edge[parent[others], others]


def update_tree_greedy(parent: np.ndarray, root: np.ndarray, edge: np.ndarray, ties: str = "strict", root_is_candidate: bool = False, tolerance: float = 1e-9) -> np.ndarray:
    """A tree that weighs no less: first the root is elected anew, then parents are revised in post-order.

    ``strict`` asks for a real gain of a new root; ``literal`` takes an even exchange as well, with which a root
    and its children may change places for ever.
    """
    parent = parent.copy()
    m = len(parent)
    if m < 2:
        return parent
    order = post_order(parent)
    old = order[-1]
    others, gain = root_gains(parent, root, edge)
    best = int(gain.argmax())
    if gain[best] > tolerance or ties == "literal" and gain[best] >= -tolerance:
        new = int(others[best])
        parent[new], parent[old] = -1, new
    else:
        new = old
    final = np.zeros(m, bool)
    final[new] = not root_is_candidate
    for j in order:
        if j == new:
            continue
        free = ~final
        free[j] = False
        if root_is_candidate:
            free[new] = True
        better = np.where(free, edge[:, j], -np.inf)
        k = int(better.argmax())
        if better[k] > edge[parent[j], j] + tolerance and not (root_is_candidate and _under(parent, k, j)):
            parent[j] = k
        final[j] = True
    return parent


def _under(parent: np.ndarray, j: int, top: int) -> bool:
    while j >= 0:
        if j == top:
            return True
        j = int(parent[j])
    return False


def update_tree_exact(root: np.ndarray, edge: np.ndarray, keep_root: int = 0) -> np.ndarray:
    """Maximum-weight tree: an edge gains the same in both directions, so a maximum spanning tree is optimal."""
    m = len(root)
    gain = edge - root[None, :]
    parent, inside = np.full(m, -1), np.zeros(m, bool)
    inside[keep_root] = True
    best, via = gain[keep_root].copy(), np.full(m, keep_root)
    for _ in range(m - 1):
        j = int(np.where(inside, -np.inf, best).argmax())
        parent[j], inside[j] = via[j], True
        closer = ~inside & (gain[j] > best)
        best[closer], via[closer] = gain[j][closer], j
    return parent


def update_machine(stats: Stats, machine: StateMachine, dynamics: str = "occupancy", floor: float = 0.0, tree: str = "greedy", ties: str = "strict") -> StateMachine:
    """The machine for a path: event models, trees if the family has them, and dynamics."""
    if machine.family == "independent":
        return fit_independent(stats, dynamics, floor)
    parent = np.empty_like(machine.parent)
    for s in range(machine.k):
        root, edge = tree_weights(int(stats.n[s]), stats.ones[s], stats.both[s])
        old_root = int(np.flatnonzero(machine.parent[s] < 0)[0])
        parent[s] = update_tree_greedy(machine.parent[s], root, edge, ties) if tree == "greedy" else update_tree_exact(root, edge, old_root)
    return fit_tree(stats, parent, dynamics, floor)
