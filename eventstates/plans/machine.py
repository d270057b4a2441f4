"""State machines: a start vector, a transition matrix and one event model per state.

Both families share one form. A model is a forest over the event types: a type without a parent occurs
with its own probability, any other with one probability where its parent is present and one where it is
absent. Independent models are forests of roots; correlated ones are trees with a single root.

Costs for decoding are whole micro-bits, so that sums do not depend on the order of addition and paths
are the same for every partitioning and engine.
"""

from __future__ import annotations

import json
from dataclasses import dataclass

import numpy as np

MICRO = 1_000_000
NEVER = 1 << 52


def micro_bits(p: np.ndarray) -> np.ndarray:
    """-log2 p in whole micro-bits; NEVER where p is 0."""
    with np.errstate(divide="ignore"):
        bits = -np.log2(np.asarray(p, float))
    return np.where(np.isfinite(bits), np.rint(np.where(np.isfinite(bits), bits, 0) * MICRO), NEVER).astype(np.int64)


@dataclass
class StateMachine:
    """K states over m types; ``parent`` is -1 for roots; roots have equal ``if_present`` and ``if_absent``."""

    init: np.ndarray
    trans: np.ndarray
    parent: np.ndarray
    if_present: np.ndarray
    if_absent: np.ndarray
    family: str = "independent"

    @property
    def k(self) -> int:
        return len(self.init)

    @property
    def m(self) -> int:
        return self.parent.shape[1]

    @classmethod
    def independent(cls, init, trans, p) -> StateMachine:
        p = np.asarray(p, float)
        return cls(np.asarray(init, float), np.asarray(trans, float), np.full(p.shape, -1), p, p.copy(), "independent")

    def emissions(self, present: np.ndarray) -> np.ndarray:
        """Micro-bits of each observation (rows of a 0/1 matrix) under each state, as rows x K."""
        # cost of type j by its own presence and its parent's; impossible ones are counted apart, so that all sums stay exact in doubles
        price = np.array([[micro_bits(q) for q in (1 - self.if_absent, 1 - self.if_present)], [micro_bits(q) for q in (self.if_absent, self.if_present)]])
        tables = np.stack([np.where(price < NEVER, price, 0), price >= NEVER]).astype(np.float64)
        alone, own, above = tables[:, 0, 0], tables[:, 1, 0] - tables[:, 0, 0], tables[:, 0, 1] - tables[:, 0, 0]
        both = tables[:, 1, 1] - tables[:, 1, 0] - above
        present = np.asarray(present)
        out = np.empty((len(present), self.k), np.int64)
        some = max(1, 4_000_000 // max(1, self.m))
        for first in range(0, len(present), some):
            x = present[first : first + some].astype(np.float64)
            for s in range(self.k):
                bits, impossible = alone[:, s].sum(axis=1)[:, None] + own[:, s] @ x.T
                child = np.flatnonzero(self.parent[s] >= 0)
                if len(child):
                    up = x[:, self.parent[s, child]]
                    more = above[:, s, child] @ up.T + both[:, s, child] @ (x[:, child] * up).T
                    bits, impossible = bits + more[0], impossible + more[1]
                out[first : first + some, s] = np.where(impossible > 0, NEVER, np.minimum(bits, NEVER))
        return out

    def bits(self, present: np.ndarray) -> np.ndarray:
        """Bits of each observation under each state, not rounded; infinite where it is impossible."""
        present = np.asarray(present, bool)
        out = np.empty((len(present), self.k))
        for s in range(self.k):
            up = np.where(self.parent[s] >= 0, present[:, np.maximum(self.parent[s], 0)], False)
            p = np.where(up, self.if_present[s], self.if_absent[s])
            with np.errstate(divide="ignore"):
                out[:, s] = -np.log2(np.where(present, p, 1 - p)).sum(axis=1)
        return out

    def start_costs(self) -> np.ndarray:
        return micro_bits(self.init)

    def step_costs(self) -> np.ndarray:
        return micro_bits(self.trans)

    def keep_states(self, used: np.ndarray) -> StateMachine:
        """Only the states of a mask; rows are not renormalised here, fitting follows."""
        return StateMachine(self.init[used], self.trans[np.ix_(used, used)], self.parent[used], self.if_present[used], self.if_absent[used], self.family)

    def same(self, other: StateMachine) -> bool:
        return self.k == other.k and all(np.array_equal(a, b) for a, b in zip(self.arrays(), other.arrays(), strict=True))

    def arrays(self) -> tuple[np.ndarray, ...]:
        return self.init, self.trans, self.parent, self.if_present, self.if_absent

    def to_json(self) -> str:
        return json.dumps({"family": self.family, **{n: a.tolist() for n, a in zip(("init", "trans", "parent", "if_present", "if_absent"), self.arrays(), strict=True)}})

    @classmethod
    def from_json(cls, text: str) -> StateMachine:
        d = json.loads(text)
        return cls(np.array(d["init"], float), np.array(d["trans"], float), np.array(d["parent"], int), np.array(d["if_present"], float), np.array(d["if_absent"], float), d["family"])


def random_tree(m: int, rng: np.random.Generator) -> np.ndarray:
    """Parents of a uniformly grown random tree; one root."""
    order, parent = rng.permutation(m), np.full(m, -1)
    for k in range(1, m):
        parent[order[k]] = order[rng.integers(k)]
    return parent


def random_machine(k: int, m: int, family: str = "independent", seed: int = 0, sticky: float = 0.0) -> StateMachine:
    """Random start: rates uniform on (0.05, 0.95), normalised uniform rows; ``sticky`` is added to the diagonal."""
    rng = np.random.Generator(np.random.Philox(seed))
    init, trans = rng.random(k) + 1e-9, rng.random((k, k)) + 1e-9 + sticky * np.eye(k)
    init, trans = init / init.sum(), trans / trans.sum(axis=1, keepdims=True)
    p = rng.uniform(0.05, 0.95, (k, m))
    if family == "independent":
        return StateMachine.independent(init, trans, p)
    parent = np.stack([random_tree(m, rng) for _ in range(k)])
    q = rng.uniform(0.05, 0.95, (k, m))
    return StateMachine(init, trans, parent, p, np.where(parent < 0, p, q), "tree")


#: Multiplier and prime of the hash that any engine can repeat.
FACTOR, PRIME = 48271, 2147483647


def hashed_share(seed: int, a: int, b: int) -> float:
    """A number in [0, 1) from three whole numbers, by two multiplicative rounds modulo a prime."""
    x = (seed * 1009 + a * 9176 + b * 131 + 7) % PRIME
    for _ in range(2):
        x = x * FACTOR % PRIME
    return x / PRIME


def hashed_machine(k: int, m: int, seed: int = 0) -> StateMachine:
    """A random start like that of :func:`random_machine`, from arithmetic that SQL can repeat."""
    p = np.array([[0.05 + 0.9 * hashed_share(seed, s, j) for j in range(m)] for s in range(k)])
    trans = np.array([[hashed_share(seed + 1, i, j) + 1e-9 for j in range(k)] for i in range(k)])
    init = np.array([hashed_share(seed + 2, s, 0) + 1e-9 for s in range(k)])
    return StateMachine.independent(init / init.sum(), trans / trans.sum(axis=1, keepdims=True), p)


def predict_next(machine: StateMachine, state: int, horizon: int = 1) -> np.ndarray:
    """Distribution over states ``horizon`` ticks after a tick in ``state``."""
    rows = machine.trans.sum(axis=1, keepdims=True)
    step = np.divide(machine.trans, rows, out=np.full_like(machine.trans, 1 / machine.k), where=rows > 0)
    return np.linalg.matrix_power(step, horizon)[state]


def expected_dwell(machine: StateMachine) -> np.ndarray:
    """Expected ticks per visit of each state."""
    stay = np.diag(machine.trans)
    return np.divide(1.0, 1 - stay, out=np.full_like(stay, np.inf), where=stay < 1)
