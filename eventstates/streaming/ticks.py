"""Event streams: ticks by event-time windows, and states decoded online with a frozen machine."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.decode import Decoder
from ..operators.timeline import TimelineSpec, alphabet_frame, build_timeline
from ..plans.learn import LearnOptions, LearnResult, learn
from ..plans.machine import StateMachine


def stream_ticks(events: DataFrame, alphabet: list[str], width: str = "10 minutes", delay: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(seq_id, window, present) per window of event time; late rows beyond ``delay`` are dropped by the watermark."""
    at = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    known = at.join(F.broadcast(alphabet_frame(events.sparkSession, alphabet)), "event")
    return known.groupBy("seq_id", F.window("ts", width, slide)).agg(F.sort_array(F.collect_set("event_idx")).alias("present"))


def session_bursts(events: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """Bursts of activity: sessions that end after a gap."""
    at = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    return at.groupBy("seq_id", F.session_window("ts", gap)).agg(F.count("*").alias("n_events"))


class OnlineDecoder:
    """Prefix scores and a buffer of back-pointers; a tick is settled once ``lag`` later ticks are in."""

    def __init__(self, machine: StateMachine, lag: int, score=None, back=(), first: int = 1):
        self.decoder, self.lag = Decoder(machine), lag
        self.score = None if score is None else np.array(score, np.int64)
        self.back, self.first = [np.array(b) for b in back], first

    def push(self, present: np.ndarray) -> list[tuple[int, int]]:
        self.score, back = self.decoder.forward(present[None, :], self.score)
        self.back.append(back[0])
        return self._settled(self.lag)

    def close(self) -> list[tuple[int, int]]:
        return self._settled(0)

    def _settled(self, keep: int) -> list[tuple[int, int]]:
        n = len(self.back) - keep
        if n <= 0:
            return []
        state, states = int(self.score.argmin()), []
        for row in self.back[::-1]:
            states.append(state)
            state = int(row[state])
        states.reverse()
        out = [(self.first + k, states[k]) for k in range(n)]
        self.back, self.first = self.back[n:], self.first + n
        return out


STATE = "score array<long>, back array<array<int>>, first long, due long, open_t array<long>, open_event array<int>"


def decode_stream(events: DataFrame, machine: StateMachine, lag: int = 64, hold: int = 1) -> DataFrame:
    """A stream of (seq_id, t, event_idx) -> (seq_id, t, state), decoded with a frozen machine.

    A tick is taken when one at least ``hold`` later has been seen, and settled ``lag`` ticks after that. Ticks without
    events count as empty; events of ticks that are taken already are late and dropped. Events may come in any order
    otherwise, within and across batches.
    """
    m = machine.m

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        score, back, first, due, open_t, open_event = state.get if state.exists else (None, [], 1, 1, [], [])
        online, due = OnlineDecoder(machine, lag, score, back, int(first)), int(due)
        ticks: dict[int, set[int]] = {}
        for t, j in [*zip(open_t, open_event), *((t, j) for f in frames for t, j in zip(f["t"], f["event_idx"]))]:
            if t >= due:
                ticks.setdefault(int(t), set()).add(int(j))
        out: list[tuple[int, int]] = []
        last = max(ticks, default=due)
        while due <= last - hold:
            x = np.zeros(m, np.uint8)
            x[list(ticks.pop(due, ()))] = 1
            out += online.push(x)
            due += 1
        left = [(t, j) for t in sorted(ticks) for j in sorted(ticks[t])]
        kept = [int(s) for s in online.score] if online.score is not None else None
        state.update((kept, [[int(s) for s in b] for b in online.back], online.first, due, [t for t, _ in left], [j for _, j in left]))
        yield pd.DataFrame({"seq_id": [key[0]] * len(out), "t": [t for t, _ in out], "state": [s for _, s in out]})

    return events.groupBy("seq_id").applyInPandasWithState(step, "seq_id long, t long, state int", STATE, "append", GroupStateTimeout.NoTimeout)


def without_repeats(events: DataFrame, keys: list[str], delay: str = "1 hour") -> DataFrame:
    """Events that a source delivers more than once, once; a repeat is known as one for ``delay`` of event time."""
    at = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    return at.dropDuplicatesWithinWatermark(keys)


def late_rows(query: StreamingQuery) -> int:
    """Rows that came after the watermark and were dropped by the stateful operators of a query, so far."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)


def relearn(spark: SparkSession, folder: str, machine: StateMachine, alphabet: list[str], spec: TimelineSpec, options: LearnOptions | None = None, publish: Callable[[LearnResult, int], None] | None = None):
    """A ``foreachBatch`` function: each batch of events (seq_id, ts, event) is added to ``folder``, and the machine learns on from the last one.

    A batch that is delivered again replaces itself. ``publish`` gets each new result and its batch, to store or to ship.
    """
    state = {"machine": machine}

    def step(batch: DataFrame, number: int) -> None:
        batch.select("seq_id", "ts", "event").write.mode("overwrite").parquet(f"{folder}/batch={number}")
        seen = spark.read.parquet(folder).select("seq_id", "ts", "event")
        line = build_timeline(seen, spec, alphabet).persist()
        try:
            if line.ticks.isEmpty():
                return
            found = learn(line, state["machine"], options)
        finally:
            line.unpersist()
        state["machine"] = found.machine
        if publish:
            publish(found, number)

    return step
