"""Synthetic logs from planted machines, as a Python data source for batch and stream."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from ..plans.machine import StateMachine


@dataclass(frozen=True)
class SynthSpec:
    """``k`` planted states, ``m`` types, ``n`` segments, ``d`` dependent pairs, mean segment length and seed.

    Lengths of a state's segments are normal around ``mean_length`` times its expected stay, relative to the mean
    of all states (``lengths='dwell'``), or times -log2 of its chance to stay (``lengths='log'``), with a variance of 5 % of
    the mean. Rates are drawn anew per segment around the state's own p (``jitter='segment'``) or per tick (``'tick'``),
    normally with variance 0.1 p and cut to [0, 1].
    """

    k: int = 10
    m: int = 20
    n: int = 100
    d: int = 10
    mean_length: int = 50
    seed: int = 0
    lengths: str = "dwell"
    jitter: str = "segment"


def planted_machine(spec: SynthSpec) -> StateMachine:
    """Random start and transition rows, random rates, and ``d`` random dependent pairs per state (a forest)."""
    rng = np.random.Generator(np.random.Philox(spec.seed))
    init, trans = rng.random(spec.k), rng.random((spec.k, spec.k))
    parent, present, absent = np.full((spec.k, spec.m), -1), rng.random((spec.k, spec.m)), rng.random((spec.k, spec.m))
    for s in range(spec.k):
        order = rng.permutation(spec.m)
        for child in range(1, min(spec.d, spec.m - 1) + 1):  # an earlier type in a random order is the parent: no cycles
            parent[s, order[child]] = order[rng.integers(child)]
    return StateMachine(init / init.sum(), trans / trans.sum(axis=1, keepdims=True), parent, np.where(parent < 0, absent, present), absent, "tree")


def planted_segments(spec: SynthSpec) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """State, first tick (from 1) and length of each segment."""
    machine = planted_machine(spec)
    rng = np.random.Generator(np.random.Philox(spec.seed + 1))
    states = [int(rng.choice(spec.k, p=machine.init))]
    while len(states) < spec.n:
        states.append(int(rng.choice(spec.k, p=machine.trans[states[-1]])))
    states = np.array(states)
    stay = np.diag(machine.trans)
    mean = 1 / (1 - np.minimum(stay, 0.999)) if spec.lengths == "dwell" else -np.log2(np.maximum(stay, 1e-9))
    mean = spec.mean_length * mean / mean.mean()
    size = np.maximum(1, np.rint(rng.normal(mean[states], np.sqrt(0.05 * mean[states])))).astype(np.int64)
    return states, np.cumsum(np.r_[1, size[:-1]]), size


def segment_presence(spec: SynthSpec, machine: StateMachine, number: int, state: int, size: int) -> np.ndarray:
    """Observations of one segment; its random numbers depend on its own number only."""
    rng = np.random.Generator(np.random.Philox([spec.seed + 2, number]))
    shape = (size, spec.m) if spec.jitter == "tick" else (1, spec.m)
    rates = [np.clip(rng.normal(p[state], np.sqrt(0.1 * p[state]), shape), 0, 1) for p in (machine.if_absent, machine.if_present)]
    dice, out = rng.random((size, spec.m)), np.zeros((size, spec.m), bool)
    done = np.zeros(spec.m, bool)
    while not done.all():
        for j in np.flatnonzero(~done):
            up = machine.parent[state, j]
            if up >= 0 and not done[up]:
                continue
            p = np.where(out[:, up], rates[1][:, j], rates[0][:, j]) if up >= 0 else rates[0][:, j]
            out[:, j], done[j] = dice[:, j] < p, True
    return out


@dataclass
class _Part(InputPartition):
    first: int
    last: int


def _spec(options: dict) -> SynthSpec:
    kinds = {f: type(getattr(SynthSpec, f)) for f in SynthSpec.__dataclass_fields__}
    lower = {f.lower(): f for f in kinds}
    return SynthSpec(**{lower[k.lower()]: kinds[lower[k.lower()]](v) for k, v in options.items() if k.lower() in lower})


def _rows(spec: SynthSpec, first: int, last: int) -> Iterator[tuple]:
    machine, (states, starts, sizes) = planted_machine(spec), planted_segments(spec)
    for number in range(first, last):
        present = segment_presence(spec, machine, number, int(states[number]), int(sizes[number]))
        for t, j in zip(*np.nonzero(present)):
            yield 0, int(starts[number] + t), f"e{j:04d}", int(states[number])


class _Reader(DataSourceReader):
    def __init__(self, spec: SynthSpec, parts: int):
        self.spec, self.parts = spec, parts

    def partitions(self):
        cut = np.linspace(0, self.spec.n, min(self.parts, self.spec.n) + 1).astype(int)
        return [_Part(int(a), int(b)) for a, b in zip(cut, cut[1:])]

    def read(self, partition):
        yield from _rows(self.spec, partition.first, partition.last)


class _StreamReader(SimpleDataSourceStreamReader):
    """A few segments per batch, as if the system were running."""

    def __init__(self, spec: SynthSpec, per_batch: int):
        self.spec, self.per_batch = spec, per_batch

    def initialOffset(self):
        return {"segment": 0}

    def read(self, start):
        end = min(self.spec.n, start["segment"] + self.per_batch)
        return _rows(self.spec, start["segment"], end), {"segment": end}

    def readBetweenOffsets(self, start, end):
        return _rows(self.spec, start["segment"], end["segment"])


class PlantedStates(DataSource):
    """``spark.read.format('planted_states').option('k', 10)...``: one partition per range of segments."""

    @classmethod
    def name(cls):
        return "planted_states"

    def schema(self):
        return "seq_id long, ts long, event string, state int"

    def reader(self, schema):
        return _Reader(_spec(self.options), int(self.options.get("parts", 8)))

    def simpleStreamReader(self, schema):
        return _StreamReader(_spec(self.options), int(self.options.get("perbatch", self.options.get("perBatch", 10))))


def planted_log(spark: SparkSession, spec: SynthSpec, parts: int = 8) -> DataFrame:
    spark.dataSource.register(PlantedStates)
    options = {k: getattr(spec, k) for k in SynthSpec.__dataclass_fields__}
    return spark.read.format("planted_states").options(**options, parts=parts).load()


def planted_on(segments: DataFrame, spec: SynthSpec) -> DataFrame:
    """(seq_id, ts, event, state): what the generator draws for given segments (number, start_t, size, state), where they lie."""

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = planted_machine(spec)
        names = np.array([f"e{j:04d}" for j in range(spec.m)])
        for batch in batches:
            for number, start, size, state in zip(*(c.to_pylist() for c in batch.columns)):
                t, j = np.nonzero(segment_presence(spec, machine, number, state, size))
                n = len(t)
                yield pa.RecordBatch.from_arrays([pa.array(np.zeros(n, np.int64)), pa.array(t + start), pa.array(names[j].tolist(), pa.string()), pa.array(np.full(n, state, np.int32))], names=["seq_id", "ts", "event", "state"])

    return segments.select("number", "start_t", "size", "state").mapInArrow(draw, "seq_id long, ts long, event string, state int")


def planted_truth(spark: SparkSession, spec: SynthSpec) -> DataFrame:
    """(seq_id, start_t, len, truth) of the planted segments."""
    rows = [(0, int(a), int(n), int(s)) for s, a, n in zip(*planted_segments(spec))]
    return spark.createDataFrame(rows, "seq_id long, start_t long, len long, truth int")
