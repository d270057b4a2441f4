"""SQL surface: functions and table functions over ticks and segments."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult, OrderingColumn, PartitioningColumn

from .functions.costs import DIVERGENCES, count_bits
from .operators.decode import Decoder
from .plans.machine import MICRO, StateMachine


def observation_bits(present: pd.Series, machine: pd.Series) -> pd.Series:
    """Bits of an observation under each state of a machine given as JSON."""
    known = {text: StateMachine.from_json(text) for text in machine.unique()}
    out = []
    for types, text in zip(present, machine):
        x = np.zeros((1, known[text].m), np.uint8)
        x[0, [int(j) for j in types]] = 1
        out.append((known[text].emissions(x)[0] / MICRO).tolist())
    return pd.Series(out)


def model_divergence(p: pd.Series, q: pd.Series) -> pd.Series:
    return pd.Series([float(DIVERGENCES["event_kl"](np.array(a), np.array(b))) for a, b in zip(p, q)])


def entropy_bits(ones: pd.Series, n: pd.Series) -> float:
    """Bits of rows of (ones, of n) under one common rate."""
    return float(count_bits(ones.sum(), n.sum() - ones.sum()))


class DecodeStates:
    """``SELECT * FROM decode_states(TABLE(ticks), machine_json)``: the best path of each sequence, in order of t."""

    @staticmethod
    def analyze(ticks: AnalyzeArgument, machine: AnalyzeArgument) -> AnalyzeResult:
        schema = T.StructType([T.StructField("seq_id", T.LongType()), T.StructField("t", T.LongType()), T.StructField("state", T.IntegerType())])
        return AnalyzeResult(schema, partitionBy=[PartitioningColumn("seq_id")], orderBy=[OrderingColumn("t")])

    def __init__(self):
        self.rows, self.machine, self.seq = [], None, None

    def eval(self, row, machine):
        self.machine, self.seq = machine, row["seq_id"]
        self.rows.append((row["t"], row["present"]))

    def terminate(self):
        if not self.rows:
            return
        machine = StateMachine.from_json(self.machine)
        present = np.zeros((len(self.rows), machine.m), np.uint8)
        for k, (_, types) in enumerate(self.rows):
            present[k, list(types)] = 1
        decoder = Decoder(machine)
        score, back = decoder.forward(present, None)
        states, _ = decoder.path(back, int(score.argmin()))
        for (t, _), s in zip(self.rows, states.tolist()):
            yield self.seq, t, s


class SegmentsOf:
    """``SELECT * FROM segments_of(TABLE(path))``: runs of equal states."""

    @staticmethod
    def analyze(path: AnalyzeArgument) -> AnalyzeResult:
        names = ("seq_id", "start_t", "end_t", "state")
        return AnalyzeResult(T.StructType([T.StructField(n, T.LongType()) for n in names]), partitionBy=[PartitioningColumn("seq_id")], orderBy=[OrderingColumn("t")])

    def __init__(self):
        self.run = None

    def eval(self, row):
        if self.run and self.run[3] == row["state"]:
            self.run[2] = row["t"]
            return
        if self.run:
            yield tuple(self.run)
        self.run = [row["seq_id"], row["t"], row["t"], row["state"]]

    def terminate(self):
        if self.run:
            yield tuple(self.run)


class ExpandStates:
    """``SELECT * FROM segments, LATERAL expand_states(start_t, end_t, state)``: a row per tick."""

    def eval(self, start: int, end: int, state: int):
        for t in range(start, end + 1):
            yield t, state


def register(spark: SparkSession) -> None:
    """Make all of it known to SQL under its name."""
    spark.udf.register("observation_bits", F.pandas_udf(observation_bits, "array<double>"))
    spark.udf.register("model_divergence", F.pandas_udf(model_divergence, "double"))
    spark.udf.register("entropy_bits", F.pandas_udf(entropy_bits, "double"))
    spark.udtf.register("decode_states", F.udtf(DecodeStates))
    spark.udtf.register("segments_of", F.udtf(SegmentsOf))
    spark.udtf.register("expand_states", F.udtf(ExpandStates, returnType="t long, state long"))
