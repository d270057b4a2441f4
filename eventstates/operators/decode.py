"""Best state paths: exact decoding in blocks, in parallel.

One tick of decoding is a min-plus product of a score vector with a matrix, and such products associate.
Where sequences are longer than a block, each block first folds its ticks into a matrix; the driver runs
the score vectors through these matrices; blocks then redo their pass from their true entry scores, so
that ties fall as in a single sequential pass, and report for each exit state the state they were entered
from. Exits are settled from right to left, and a last pass counts along the path or writes it out.
Sequences of one block take that last pass only. Ticks never move: every pass is a map over partitions.
Inside a block many strips of ticks advance at once in numpy, so that the interpreter steps once for each tick
of a strip, not of the block.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from math import ceil, sqrt

import numpy as np
import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.costs import count_bits
from ..plans.machine import NEVER, StateMachine
from .blocks import Packed, blocks_of, chunks_of, packed_of, tick_rows
from .timeline import Chunk, LocalLog, Timeline, distinct, merge_pieces

#: Rounds in which all strips whose entry scores changed run again together; after them one strip at a time does.
MOST_ROUNDS = 8
#: Longest sequence that is decoded side by side with others.
SHORT = 512
#: What stands for NEVER among scores of 32 bits; the sum of three still fits.
SHORT_NEVER = 1 << 29


@dataclass
class Stats:
    """Counts along a path; they add up over disjoint sets of ticks. ``both`` is empty unless pairs are asked for."""

    n: np.ndarray
    ones: np.ndarray
    both: np.ndarray
    moves: np.ndarray
    starts: np.ndarray
    mark: int = 0

    @classmethod
    def zero(cls, k: int, m: int, pairs: bool = False) -> Stats:
        return cls(*(np.zeros(shape, np.int64) for shape in (k, (k, m), (k, m, m) if pairs else (0, m, m), (k, k), k)))

    def add(self, other: Stats) -> None:
        for a, b in zip(self.arrays(), other.arrays(), strict=True):
            a += b
        self.mark = (self.mark + other.mark) & (2**64 - 1)

    def arrays(self) -> tuple[np.ndarray, ...]:
        return self.n, self.ones, self.both, self.moves, self.starts

    def pack(self) -> bytes:
        return b"".join(a.astype("<i8").tobytes() for a in self.arrays()) + self.mark.to_bytes(8, "little")

    @classmethod
    def unpack(cls, raw: bytes, k: int, m: int, pairs: bool = False) -> Stats:
        out, at = cls.zero(k, m, pairs), 0
        for a in out.arrays():
            a[...] = np.frombuffer(raw, "<i8", a.size, at).reshape(a.shape)
            at += 8 * a.size
        out.mark = int.from_bytes(raw[at : at + 8], "little")
        return out

    def only(self, used: np.ndarray) -> Stats:
        return Stats(self.n[used], self.ones[used], self.both[used] if len(self.both) else self.both, self.moves[np.ix_(used, used)], self.starts[used], self.mark)

    @property
    def ticks(self) -> int:
        return int(self.n.sum())

    def cells(self, machine: StateMachine) -> tuple[np.ndarray, ...]:
        """Counts per state and type: with parent present (on, off), with parent absent or without one (on, off)."""
        up = np.maximum(machine.parent, 0)
        state = np.arange(machine.k)[:, None]
        root = machine.parent < 0
        if root.all():
            none = np.zeros_like(self.ones)
            return none, none, self.ones, self.n[:, None] - self.ones
        on_up = np.where(root, 0, self.both[state, up, np.arange(machine.m)[None, :]])
        n_up = np.where(root, 0, self.ones[state, up])
        return on_up, n_up - on_up, self.ones - on_up, self.n[:, None] - n_up - self.ones + on_up

    def state_bits(self, machine: StateMachine) -> np.ndarray:
        """Event bits of the ticks of each state."""
        on_up, off_up, on, off = self.cells(machine)
        return sum(_cost(c, p).sum(axis=1) for c, p in ((on_up, machine.if_present), (off_up, 1 - machine.if_present), (on, machine.if_absent), (off, 1 - machine.if_absent)))

    def event_bits(self, machine: StateMachine) -> float:
        return float(self.state_bits(machine).sum())

    def switch_bits(self, machine: StateMachine) -> float:
        moves = self.moves * (1 - np.eye(machine.k, dtype=np.int64))
        return float(_cost(self.starts, machine.init).sum() + _cost(moves, machine.trans).sum())

    def stay_bits(self, machine: StateMachine) -> float:
        return float(_cost(np.diag(self.moves), np.diag(machine.trans)).sum())

    def objective(self, machine: StateMachine) -> float:
        return self.event_bits(machine) + self.switch_bits(machine) + self.stay_bits(machine)

    def n_segments(self) -> int:
        return int(self.starts.sum() + self.moves.sum() - np.trace(self.moves))

    def own_event_bits(self) -> float:
        """Event bits of independent models fitted to these counts."""
        return float(count_bits(self.ones, self.n[:, None] - self.ones).sum())


def _cost(n: np.ndarray, p: np.ndarray) -> np.ndarray:
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(n > 0, -n * np.log2(p), 0.0)


def _relative(matrix: np.ndarray) -> np.ndarray:
    least = matrix.min(axis=(0, 1))
    return np.where(matrix >= NEVER, NEVER, matrix - np.where(least < NEVER, least, 0))


def _product(matrices: np.ndarray, more: Callable[[int], np.ndarray]) -> np.ndarray:
    """Paths on through each middle state in turn, so that no array of k^3 entries a strip is made."""
    best = matrices[:, 0, None] + more(0)
    for middle in range(1, matrices.shape[1]):
        np.minimum(best, matrices[:, middle, None] + more(middle), out=best)
    return best


@dataclass
class Strips:
    """Scores of a block: of strips of equal length (tick, state, strip) with their entries, and of the ticks after these."""

    step: np.ndarray
    begun: np.ndarray
    kept: np.ndarray
    last: np.ndarray
    after: np.ndarray
    never: int

    def below(self, limit: int) -> bool:
        """Whether all scores of possible states are."""
        return not any(((x >= limit) & (x < self.never)).any() for x in (self.kept, self.after))

    def trace(self, states: np.ndarray, exit_state: int | None) -> int:
        """Fill in the states of the best path, and return the one before it.

        Strips are traced together, from the best state at the end of each at first, and again while the strip after
        one is entered from another state. Paths soon meet; where they don't, strips are settled one by one from the right.
        """
        length, _, strips = self.kept.shape
        final = self.after[-1] if len(self.after) else self.last
        state = int(final.argmin()) if exit_state is None else exit_state
        for t in range(len(self.after) - 1, -1, -1):
            states[length * strips + t] = state
            state = int(((self.after[t - 1] if t else self.last) + self.step[:, state]).argmin())
        if not strips:
            return state
        found, ahead, leave = np.empty((length, strips), np.int64), np.empty(strips, np.int64), self.kept[-1].argmin(axis=0)
        leave[-1] = state
        at, rounds = np.arange(strips), 0
        while len(at):
            self._back(found, ahead, leave[at], at, rounds > 0)
            rounds += 1
            due = np.r_[ahead[1:], state]
            at = np.flatnonzero(due != leave)
            at = at if rounds < MOST_ROUNDS else at[-1:]
            leave[at] = due[at]
        states[: length * strips] = found.T.ravel()
        return int(ahead[0])

    def _back(self, found: np.ndarray, ahead: np.ndarray, state: np.ndarray, at: np.ndarray, known: bool) -> None:
        step = np.ascontiguousarray(self.step.T)
        for t in range(len(self.kept) - 1, -1, -1):
            if known:
                if t % 16 == 0:
                    on = found[t, at] != state
                    at, state = at[on], state[on]
                    if not len(at):
                        return
                found[t, at] = state
            else:
                found[t] = state
            before = self.kept[t - 1] if t else self.begun
            state = ((before[:, at] if known else before).T + step[state]).argmin(axis=1)
        ahead[at] = state


class Decoder:
    """The recurrences on one block: observations as rows of a 0/1 matrix."""

    def __init__(self, machine: StateMachine):
        self.machine = machine
        self.start, self.step = machine.start_costs(), machine.step_costs()

    def observed(self, present: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Emission costs of the distinct observations of the block, and which one each tick shows."""
        first, which = distinct(present)
        return self.machine.emissions(present[first]), which

    def _settle(self, score: np.ndarray) -> np.ndarray:
        """Scores relative to the best one; a column per strip where there are several."""
        least = score.min(axis=0)
        if (least >= NEVER).any():
            raise ValueError("no state path is possible under this machine")
        return np.where(score >= NEVER, NEVER, score - least)

    def _march(self, score: np.ndarray, step: np.ndarray, cost: np.ndarray, which: np.ndarray, kept: np.ndarray, at: np.ndarray, known: bool, never: int) -> None:
        """Advance the strips ``at`` tick by tick, all at once, and keep their scores; each stops where it meets those kept before."""
        step = step[:, :, None]
        reach = np.empty((*step.shape[:2], len(at)), score.dtype)
        for t, row in enumerate(which):
            np.add(score[:, None, :], step, out=reach)
            score = reach.min(axis=0)
            score += cost.take(row[at] if known else row, axis=1)
            least, out = score.min(axis=0), score >= never
            if least.max() >= never:
                raise ValueError("no state path is possible under this machine")
            score -= least
            np.copyto(score, never, where=out)
            if known and t % 16 == 15:
                on = (kept[t][:, at] != score).any(axis=0)
                if not on.all():
                    at, score = at[on], np.ascontiguousarray(score[:, on])
                    reach = np.empty((*step.shape[:2], len(at)), score.dtype)
                if not len(at):
                    return
            if known:
                kept[t][:, at] = score
            else:
                kept[t] = score

    def _strips(self, cost: np.ndarray, which: np.ndarray, entry: np.ndarray) -> Strips:
        """Relative scores after every tick, the same as tick by tick, in short whole numbers where these hold them."""
        cost = np.ascontiguousarray(cost.T)
        most = sum(int(x[x < NEVER].max(initial=0)) for x in (self.step, cost))
        if most < SHORT_NEVER // 2 and entry[entry < NEVER].max(initial=0) < SHORT_NEVER - most:
            step, cost_, entry_ = (np.minimum(x, SHORT_NEVER).astype(np.int32) for x in (self.step, cost, entry))
            try:
                found = self._advanced(step, cost_, which, entry_, SHORT_NEVER)
            except ValueError:  # by a score out of range or in earnest: the long numbers tell
                found = None
            if found is not None and found.below(SHORT_NEVER - most):
                return found
        return self._advanced(self.step, cost, which, entry, NEVER)

    def _advanced(self, step: np.ndarray, cost: np.ndarray, which: np.ndarray, entry: np.ndarray, never: int) -> Strips:
        """Strips of the block advance together from guessed entries. A strip runs again while the scores at the end of
        the one before it differ from those it began with, so when none differ all are exact. Scores soon forget where
        they began; where they don't, strips are settled one by one from the left.
        """
        n, k = len(which), len(step)
        least = max(32, ceil(sqrt(n) / 2))
        length = min(range(least, min(least + 64, n) + 1), key=lambda x: n % x, default=least)  # few ticks are left over
        strips = n // length
        seen = np.ascontiguousarray(which[: strips * length].reshape(strips, length).T)
        kept = np.empty((length if strips else 0, k, strips), step.dtype)
        begun = np.zeros((k, strips), step.dtype)
        last = entry
        if strips:
            begun[:, 0] = entry
            at, rounds = np.arange(strips), 0
            while len(at):
                self._march(np.ascontiguousarray(begun[:, at]), step, cost, seen, kept, at, rounds > 0, never)
                rounds += 1
                due = np.c_[entry, kept[-1][:, :-1]]
                at = np.flatnonzero((due != begun).any(axis=0))
                at = at if rounds < MOST_ROUNDS else at[:1]
                begun[:, at] = due[:, at]
            last = kept[-1][:, -1]
        rest = which[strips * length :]
        after = np.empty((len(rest), k, 1), step.dtype)
        if len(rest):
            self._march(np.ascontiguousarray(last[:, None]), step, cost, rest[:, None], after, np.zeros(1, np.int64), False, never)
        return Strips(step, begun, kept, last, after[:, :, 0], never)

    def _scores(self, cost: np.ndarray, which: np.ndarray, entry: np.ndarray) -> np.ndarray:
        found = self._strips(cost, which, entry)
        out = np.concatenate([found.kept.transpose(2, 0, 1).reshape(-1, self.machine.k), found.after]).astype(np.int64)
        return out if found.never == NEVER else np.where(out >= found.never, NEVER, out)

    def best_path(self, entry: np.ndarray | None, exit_state: int | None, seen: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, int]:
        """What :meth:`path` gives after :meth:`forward`, by way of the states on the path alone; without an exit state the best one."""
        (cost, which), opened = seen, int(entry is None)
        if opened:
            entry = self._settle(self.start + cost[which[0]])
        states, found = np.empty(len(which), np.int64), self._strips(cost, which[opened:], entry)
        ahead = found.trace(states[opened:], exit_state)
        if opened:
            states[0], ahead = ahead, 0
        return states, ahead

    def forward(self, present: np.ndarray, entry: np.ndarray | None, pointers: bool = True, seen: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray | None]:
        """Relative scores after the block, and for each tick and state the state before it. ``seen``: what observed() gives for it."""
        cost, which = seen or self.observed(present)
        k, opened = self.machine.k, entry is None
        if opened:
            entry = self._settle(self.start + cost[which[0]])
        scores = self._scores(cost, which[int(opened) :], entry)
        if not pointers:
            return scores[-1] if len(scores) else entry, None
        back = np.zeros((len(which), k), np.uint8 if k <= 256 else np.uint16)
        before, step = np.concatenate([entry[None], scores]), self.step.T[None]
        some = max(1, 1_000_000 // k**2)
        for a in range(0, len(scores), some):
            part = before[a : min(a + some, len(scores))]
            back[int(opened) + a : int(opened) + a + len(part)] = (part[:, None, :] + step).argmin(axis=2)
        return before[-1], back

    def side_by_side(self, first: np.ndarray, size: np.ndarray, cost: np.ndarray, which: np.ndarray) -> np.ndarray:
        """Best paths of whole sequences that lie one after the other, a tick of all of them at a time; ties as in one sequence."""
        order = np.argsort(-size, kind="stable")
        at, size, cost = first[order], size[order], np.ascontiguousarray(cost.T)
        live = np.searchsorted(-size, -np.arange(1, size[0] + 2), side="right")  # sequences with so many ticks
        back = np.empty((int(size.sum()), self.machine.k), np.uint8 if self.machine.k <= 256 else np.uint16)
        place = np.cumsum(size) - size
        score, last = self._settle(self.start[:, None] + cost[:, which[at]]), np.empty(len(at), np.int64)
        step = self.step[:, :, None]
        for t in range(int(size[0])):
            now = live[t]
            if t:
                reach = score[:, None, :now] + step
                back[place[:now] + t] = reach.argmin(axis=0).T
                score = self._settle(reach.min(axis=0) + cost[:, which[at[:now] + t]])
            last[live[t + 1] : now] = score[:, live[t + 1] : now].argmin(axis=0)
        states = np.empty(len(which), np.int64)
        for t in range(int(size[0]) - 1, -1, -1):
            now = live[t]
            states[at[:now] + t] = last[:now]
            if t:
                last[:now] = back[place[:now] + t, last[:now]]
        return states

    def matrices(self, cost: np.ndarray, seen: np.ndarray) -> np.ndarray:
        """Least relative cost from each state before a strip to each state at its end, for all strips (columns of ``seen``)."""
        out = np.repeat(np.where(np.eye(self.machine.k, dtype=bool), 0, NEVER)[:, :, None], seen.shape[1], axis=2)
        for now in seen:
            out = _relative(_product(out, lambda i: self.step[i][None, :, None]) + cost[:, now][None])
        return out

    def transfer(self, present: np.ndarray) -> np.ndarray:
        """Least relative cost from each state before the block to each state at its end: strips together, then their product."""
        cost, which = self.observed(present)
        cost = np.ascontiguousarray(cost.T)
        length = max(32, ceil(sqrt(len(which))))
        strips = len(which) // length
        parts = []
        if strips:
            found = self.matrices(cost, which[: strips * length].reshape(strips, length).T)
            parts += [found[:, :, s] for s in range(strips)]
        if len(which) > strips * length:
            parts.append(self.matrices(cost, which[strips * length :, None])[:, :, 0])
        out = parts[0][:, :, None]
        for part in parts[1:]:
            out = _relative(_product(out, lambda i, part=part: part[i][None, :, None]))
        return out[:, :, 0]

    def left_from(self, entry: np.ndarray, cost: np.ndarray, seen: np.ndarray, size: np.ndarray) -> np.ndarray:
        """The state before each block (a column) on its best path, from its first ticks; -1 where they leave it open.

        Blocks no longer than that are passed to their end.
        """
        step, ticks = self.step[:, :, None], np.arange(len(seen))[:, None] < size
        before = [entry]
        for now, here in zip(seen, ticks):
            reach = (before[-1][:, None] + step).min(axis=0) + cost[:, now]
            before.append(np.where(here, self._settle(np.where(here, reach, before[-1])), before[-1]))
        last = before.pop()
        state = np.where(size <= len(seen), last.argmin(axis=0), np.arange(len(last))[:, None])
        for score, here in zip(before[::-1], ticks[::-1]):
            state = np.where(here, np.take_along_axis((score[:, None] + step).argmin(axis=0), state, 0), state)
        one = state[last.argmin(axis=0), np.arange(len(size))]
        return np.where(((state == one) | (last >= NEVER)).all(axis=0), one, -1)

    def path(self, back: np.ndarray, exit_state: int) -> tuple[np.ndarray, int]:
        """States of the block that end in ``exit_state``, and the state before the block."""
        states, state = np.empty(len(back), np.int64), exit_state
        rows = back.tolist()
        for t in range(len(rows) - 1, -1, -1):
            states[t] = state
            state = rows[t][state]
        return states, state


def through(score: np.ndarray, matrix: np.ndarray) -> np.ndarray:
    out = (score[:, None] + matrix).min(axis=0)
    return np.where(out >= NEVER, NEVER, out - out.min())


def gathered(timeline: Timeline, kernel: Callable[[Iterable[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> pa.Table:
    """What the kernel gives for all ticks: where they lie, all partitions at once, or here if the program holds them."""
    held = timeline.held()
    if held is not None:
        return pa.Table.from_batches([*kernel(held)])
    packed, m = packed_of(timeline), timeline.m
    if packed is None:
        return tick_rows(timeline.ticks).mapInArrow(kernel, schema).toArrow()
    return pa.Table.from_batches(packed.rdd.mapPartitions(lambda chunks: kernel(Packed(chunks, m))).collect())


class Local:
    """What kernels get here in place of a broadcast."""

    def __init__(self, value):
        self.value = value

    def unpersist(self) -> None:
        pass


def shared(timeline: Timeline, value):
    """A value for the kernels of :func:`gathered`."""
    return Local(value) if timeline.held() is not None else timeline.ticks.sparkSession.sparkContext.broadcast(value)


def each_alone(timeline: Timeline | LocalLog, names: list[str], work: Callable, then: Callable | None = None) -> list:
    """``work(timeline, name)`` for each name: a task each over a timeline that the program holds, else one after the other.

    With ``then(name, found)``, which runs here, the list is of what it gives, and jobs of all names over a longer timeline
    run side by side, so that the last tasks of one don't leave others idle.
    """
    held = None if isinstance(timeline, LocalLog) else timeline.held()
    if held is not None and timeline.ticks is not None:
        sc = timeline.ticks.sparkSession.sparkContext
        shipped = sc.broadcast(Timeline(None, timeline.alphabet, timeline.spec, True, held))
        found = dict(sc.parallelize(names, len(names)).map(lambda name: (name, work(shipped.value, name))).collect())
        shipped.unpersist()
        return [then(name, found[name]) if then else found[name] for name in names]
    if then is None or isinstance(timeline, LocalLog) or timeline.ticks is None:
        done = [work(timeline, name) for name in names]
        return [then(*x) for x in zip(names, done)] if then else done
    is_long(timeline)  # packs it before they begin
    with ThreadPoolExecutor(len(names)) as pool:
        run = inheritable_thread_target(timeline.ticks.sparkSession)(lambda name: then(name, work(timeline, name)))
        return [*pool.map(run, names)]


def count_path(present: np.ndarray, t: np.ndarray, seq: int, states: np.ndarray, before: int | None, machine: StateMachine, pairs: bool) -> Stats:
    return count_chunk(Chunk(np.array([seq]), np.zeros(1, np.int64), np.zeros(1, np.int64), t, present), states, np.array([-1 if before is None else before]), machine, pairs)


def count_chunk(chunk: Chunk, states: np.ndarray, before: np.ndarray, machine: StateMachine, pairs: bool) -> Stats:
    """Counts along the paths of all blocks; ``before`` is the state before each, -1 where a sequence begins."""
    k = machine.k
    out = Stats.zero(k, machine.m, pairs)
    out.n += np.bincount(states, minlength=k)
    one, which = chunk._distinct or (None, None)
    few = one is not None and k * len(one) <= len(states)  # observations of each state are counted, not looked at one by one
    if few:
        kinds = chunk.present[one].astype(np.float64)
        seen = np.bincount(states * len(one) + which, minlength=k * len(one)).reshape(k, len(one)).astype(np.float64)
        out.ones += np.rint(seen @ kinds).astype(np.int64)
        if pairs:
            out.both += np.rint(np.stack([(kinds * row[:, None]).T @ kinds for row in seen])).astype(np.int64)
    for s in [] if few else np.flatnonzero(out.n):
        rows = chunk.present[states == s]
        out.ones[s] = rows.sum(axis=0, dtype=np.int64)
        if pairs:
            rows = rows.astype(np.float64)
            out.both[s] = np.rint(rows.T @ rows).astype(np.int64)
    earlier = np.r_[-1, states[:-1]]
    earlier[chunk.first] = before
    moved = earlier >= 0
    out.moves += np.bincount(earlier[moved] * k + states[moved], minlength=k * k).reshape(k, k)
    out.starts += np.bincount(states[~moved], minlength=k)
    seqs = np.repeat(chunk.seq.astype(np.int64).view(np.uint64), chunk.size)
    word = (chunk.t.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) ^ (states.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)) ^ seqs
    word ^= word >> np.uint64(29)
    out.mark = int((word * np.uint64(0xBF58476D1CE4E5B9)).sum(dtype=np.uint64))
    return out


def is_long(timeline: Timeline | LocalLog) -> bool:
    if isinstance(timeline, LocalLog):
        return False
    held = timeline.held()
    if held is not None:
        return any(block > 0 for _, block, _, _ in held.blocks)
    packed = packed_of(timeline)
    if packed is not None:
        return any(block > 0 for _, block, _ in packed.long)
    return (timeline.ticks.agg(F.max("block")).first()[0] or 0) > 0


def edge_exits(timeline: Timeline, machine: StateMachine) -> dict[tuple[int, int], tuple[list[int] | None, int | None]] | None:
    """Entry scores and exit states of blocks, from the ticks beside their edges alone; None where these don't settle them.

    Scores soon forget where they began: once all states before some last ticks of a block lead to the same relative
    scores at its end, those are the entry scores of the next block, whatever came before. In the same way, once all states
    after some first ticks of the next block trace back to one state, that is the exit. Both are then exact, ties included.
    The exit of a last block is left to the pass that decodes it.
    """
    packed = None if timeline.held() is not None else packed_of(timeline)
    edges = packed.edges() if packed is not None else None
    if edges is None:
        return None
    decoder, k, n = Decoder(machine), machine.k, len(edges.size)
    cost = np.ascontiguousarray(machine.emissions(edges.patterns).T)
    entry, leave, due = np.zeros((k, n), np.int64), np.full(n, -1), np.arange(n)
    for width in edges.widths:
        made = decoder.matrices(cost, edges.tail[due, -width:].T)
        least = made.min(axis=1)
        alive = least < NEVER
        made = np.where(made >= NEVER, NEVER, made - np.where(alive, least, 0)[:, None])
        one = np.take_along_axis(made, alive.argmax(axis=0)[None, None], 0)
        known = ((made == one) | ~alive[:, None]).all(axis=(0, 1)) & alive.any(axis=0)
        entry[:, due[known]] = one[0][:, known]
        leave[due[known]] = decoder.left_from(entry[:, due[known]], cost, edges.head[due[known], :width].T, edges.size[due[known]])
        due = np.flatnonzero(leave < 0)
        if not len(due):
            break
    if len(due):
        return None
    exits: dict[tuple[int, int], tuple[list[int] | None, int | None]] = {(seq, block): (None, None) for seq, block, _ in packed.long}
    for (a, b), scores, state in zip(edges.between, entry.T.tolist(), leave.tolist()):
        exits[a] = (exits[a][0], state)
        exits[b] = (scores, exits[b][1])
    return exits


def block_exits(timeline: Timeline, machine: StateMachine) -> dict[tuple[int, int], tuple[list[int] | None, int]]:
    """For each block of sequences that have several: entry scores and exit state.

    What comes to the driver is a K x K matrix per block; blocks hold a hundred thousand ticks, so their number
    stays small beside the log. A first block that isn't full is the only one of its sequence and sends nothing.
    """
    near = edge_exits(timeline, machine)
    if near is not None:
        return near
    shipped = shared(timeline, machine)
    m, full = timeline.m, timeline.spec.block_ticks

    def fold(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder(shipped.value)
        for seq, block, _, present in blocks_of(batches, m):
            if block == 0 and len(present) < full:
                continue
            made = decoder.forward(present, None, False)[0] if block == 0 else decoder.transfer(present)
            yield pa.RecordBatch.from_arrays([pa.array([seq]), pa.array([block]), pa.array([made.astype("<i8").tobytes()], pa.binary())], names=["seq_id", "block", "made"])

    folded: dict[int, list[tuple[int, bytes]]] = {}
    for r in gathered(timeline, fold, "seq_id long, block long, made binary").to_pylist():
        folded.setdefault(r["seq_id"], []).append((r["block"], r["made"]))
    entries: dict[tuple[int, int], np.ndarray | None] = {}
    ends: dict[int, tuple[int, int]] = {}
    for seq, parts in folded.items():
        score = None
        for block, raw in sorted(parts):
            entries[seq, block] = score
            made = np.frombuffer(raw, "<i8")
            score = made if score is None else through(score, made.reshape(machine.k, machine.k))
        ends[seq] = (block, int(score.argmin()))
    given = shared(timeline, entries)

    def trace(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder(shipped.value)
        for seq, block, _, present in blocks_of(batches, m):
            if block == 0:
                continue
            _, back = decoder.forward(present, given.value[seq, block])
            state = np.arange(decoder.machine.k)
            for row in back[::-1]:
                state = row[state]
            yield pa.RecordBatch.from_arrays([pa.array([seq]), pa.array([block]), pa.array([state.tolist()], pa.list_(pa.int64()))], names=["seq_id", "block", "before"])

    before = {(r["seq_id"], r["block"]): r["before"] for r in gathered(timeline, trace, "seq_id long, block long, before array<long>").to_pylist()}
    exits: dict[tuple[int, int], tuple[list[int] | None, int]] = {}
    for seq, (last, state) in ends.items():
        for block in range(last, -1, -1):
            entry = entries[seq, block]
            exits[seq, block] = (None if entry is None else entry.tolist(), state)
            if block:
                state = before[seq, block][state]
    return exits


def _decoded(decoder: Decoder, exits: dict | None, chunk: Chunk) -> tuple[np.ndarray, np.ndarray]:
    """States of all ticks, and the state before each block, -1 where a sequence begins. Short sequences go side by side."""
    states, before, size = np.empty(len(chunk.t), np.int64), np.full(len(chunk.seq), -1), chunk.size
    one, which = chunk.distinct()
    cost = decoder.machine.emissions(chunk.present[one])
    alone = (chunk.block > 0) | (size > SHORT)
    if exits:
        alone |= np.array([key in exits for key in zip(chunk.seq.tolist(), chunk.block.tolist())], bool)
    for i in np.flatnonzero(alone):
        rows = slice(chunk.first[i], chunk.first[i] + size[i])
        entry, exit_state = exits.get((int(chunk.seq[i]), int(chunk.block[i])), (None, None)) if exits else (None, None)
        states[rows], ahead = decoder.best_path(None if entry is None else np.array(entry), exit_state, (cost, which[rows]))
        before[i] = ahead if chunk.block[i] else -1
    if not alone.all():
        found = decoder.side_by_side(chunk.first[~alone], size[~alone], cost, which)
        short = np.repeat(~alone, size)
        states[short] = found[short]
    return states, before


def path_stats(timeline: Timeline | LocalLog, machine: StateMachine, pairs: bool = False, long: bool | None = None) -> Stats:
    """Decode and count: one row of counts per partition comes back."""
    if isinstance(timeline, LocalLog):
        if not len(timeline.present):
            return Stats.zero(machine.k, timeline.m, pairs)
        n = len(timeline.present)
        whole = Chunk(*np.zeros((3, 1), np.int64), np.arange(1, n + 1), timeline.present)
        return count_chunk(whole, *_decoded(Decoder(machine), None, whole), machine, pairs)
    long = is_long(timeline) if long is None else long
    shipped = shared(timeline, (machine, block_exits(timeline, machine) if long else None))
    m = timeline.m

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine, exits = shipped.value
        decoder, total = Decoder(machine), Stats.zero(machine.k, m, pairs)
        for chunk in chunks_of(batches, m):
            total.add(count_chunk(chunk, *_decoded(decoder, exits, chunk), machine, pairs))
        yield pa.RecordBatch.from_arrays([pa.array([total.pack()], pa.binary())], names=["stats"])

    out = Stats.zero(machine.k, m, pairs)
    for r in gathered(timeline, count, "stats binary").to_pylist():
        out.add(Stats.unpack(r["stats"], machine.k, m, pairs))
    shipped.unpersist()
    return out


def decode(timeline: Timeline, machine: StateMachine, long: bool | None = None) -> DataFrame:
    """(seq_id, block, t, state) of the best path."""
    long = is_long(timeline) if long is None else long
    shipped = timeline.ticks.sparkSession.sparkContext.broadcast((machine, block_exits(timeline, machine) if long else None))
    m = timeline.m

    def write(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine, exits = shipped.value
        decoder = Decoder(machine)
        for chunk in chunks_of(batches, m):
            states, size = _decoded(decoder, exits, chunk)[0], chunk.size
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(chunk.seq, size)), pa.array(np.repeat(chunk.block, size)), pa.array(chunk.t), pa.array(states.astype(np.int32))], names=["seq_id", "block", "t", "state"])

    return tick_rows(timeline.ticks).mapInArrow(write, "seq_id long, block long, t long, state int")


def emission_bits(patterns: DataFrame, machine: StateMachine) -> DataFrame:
    """(present) -> (present, state, micro_bits): what each observation costs under each state, as the decoder charges it."""

    def price(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(0)
            present = np.zeros((batch.num_rows, machine.m), np.uint8)
            present[np.repeat(np.arange(batch.num_rows), np.diff(lists.offsets.to_numpy())), lists.flatten().to_numpy()] = 1
            cost = machine.emissions(present)
            for s in range(machine.k):
                yield pa.RecordBatch.from_arrays([lists, pa.array(np.full(batch.num_rows, s, np.int32)), pa.array(cost[:, s])], names=["present", "state", "micro_bits"])

    return patterns.select("present").mapInArrow(price, "present array<int>, state int, micro_bits long")


def path_to_segments(path: DataFrame) -> DataFrame:
    """(seq_id, start_t, len, state, end_t, seg_no): runs inside blocks, stitched at block edges."""
    within = Window.partitionBy("seq_id", "block").orderBy("t")
    fresh = F.when(F.lag("state").over(within) == F.col("state"), 0).otherwise(1)
    marked = path.withColumn("_new", fresh).withColumn("_run", F.sum("_new").over(within.rowsBetween(Window.unboundedPreceding, 0)))
    pieces = marked.groupBy("seq_id", "block", "_run").agg(F.min("t").alias("start_t"), F.count("*").alias("len"), F.first("state").alias("state"))
    numbered = merge_pieces(pieces, "state")
    return numbered.select("seq_id", F.col("no").cast("long").alias("seg_no"), "start_t", (F.col("start_t") + F.col("len") - 1).alias("end_t"), "len", "state")


def segments_to_path(segments: DataFrame, block_ticks: int = 100_000) -> DataFrame:
    t = F.explode(F.sequence("start_t", "end_t"))
    return segments.select("seq_id", t.alias("t"), "state").withColumn("block", F.floor((F.col("t") - 1) / block_ticks)).select("seq_id", "block", "t", "state")
