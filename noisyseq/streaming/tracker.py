"""Symbol and pattern match over streams of events, per closed session.

A sequence is a user's session. The state of an open session is the best value of each
pattern so far and its last symbols, as many as the longest pattern has less one, so it
does not grow with the session. When the watermark passes the session's end, one row
leaves for each pattern; sums and counts of them merge over batches, and late rows
are dropped by the watermark.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterable, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from noisyseq.functions.lattice import Pattern, pid
from noisyseq.operators import kernel
from noisyseq.sources.sequences import EVENT_TYPES, coded
from noisyseq.sources.storage import own_dir

CLOSED = "sid long, ended timestamp, pid string, value double, symbols long"


def event_stream(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """Events as they arrive in files: ts, sid, sym."""
    import os

    schema = spark.read.parquet(path).schema
    at = path if os.path.isdir(path) else os.path.dirname(path)
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("pathGlobFilter", "*" if at == path else os.path.basename(path)).parquet(at)
    return raw.select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").cast("long").alias("sid"), "event_id", coded(F.col("event_type"), EVENT_TYPES).alias("sym"))


def windowed_symbol_match(events: DataFrame, matrix: DataFrame, late: str = "1 hour", width: str = "1 day") -> DataFrame:
    """Per window and true symbol: sum of the users' best values, and the users, so that means of windows can be merged.

    The best value of a user in a window comes first, then the sum over users: two
    stateful aggregations, each bounded by the watermark.
    """
    near = events.withWatermark("ts", late).join(F.broadcast(matrix), F.col("sym") == F.col("observed"))  # a matrix of checked size
    best = near.groupBy(F.window("ts", width), "sid", "truth").agg(F.max("p").alias("best"))
    return best.groupBy("window", "truth").agg(F.sum("best").alias("total"), F.count("*").alias("users"))


def symbol_match_now(spark: SparkSession, path: str, matrix: DataFrame) -> DataFrame:
    """Drain a stream of whole history into a table of per-user best values, then their sums: equal to the batch answer."""
    best = event_stream(spark, path).join(F.broadcast(matrix), F.col("sym") == F.col("observed")).groupBy("sid", "truth").agg(F.max("p").alias("best"))
    at = f"{own_dir(spark)}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/best")

    run = best.writeStream.outputMode("complete").foreachBatch(keep).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    found = spark.read.schema(best.schema).parquet(f"{at}/best")
    return found.groupBy(F.col("truth").alias("sym")).agg(F.round(F.sum("best") * 100).cast("long").alias("total"), F.count("*").alias("users"))


class Session:
    """Best value of each pattern over a sequence that arrives piece by piece."""

    def __init__(self, patterns: Sequence[Pattern], matrix: kernel.Matrix, tail: list[int] | None = None, best: list[float] | None = None, seen: int = 0):
        self.patterns, self.matrix = list(patterns), matrix
        self.keep = max(len(p) for p in patterns) - 1
        self.tail, self.best, self.seen = tail or [], best or [0.0] * len(patterns), seen

    def add(self, symbols: Iterable[int]) -> None:
        """All windows that the new symbols end, by the batch kernel; those within the tail were there before and change nothing."""
        new = list(symbols)
        whole = [*self.tail, *new]
        counter = kernel.Counter(self.patterns, self.matrix)
        counter.add_flat(np.array(whole, np.int64), np.array([len(whole)]))
        self.best = [max(a, float(b)) for a, b in zip(self.best, counter.tops, strict=True)]
        self.seen += len(new)
        self.tail = whole[len(whole) - self.keep :] if self.keep else []


def track(events: DataFrame, patterns: Sequence[Pattern], entries: dict[tuple[int, int], float], gap_ms: int = 3_600_000, late: str = "1 hour") -> DataFrame:
    """One row for each closed session and pattern: its best value.

    A session closes when the watermark has passed its last event by ``gap_ms``. Events of a
    batch are taken in order of time within it.
    """
    own, matrix = sorted(set(patterns)), kernel.Matrix(entries)

    def step(key, frames, state: GroupState):
        if state.hasTimedOut:
            tail, best, seen, last = state.get
            state.remove()
            session = Session(own, matrix, json.loads(tail), json.loads(best), seen)
            yield pd.DataFrame({"sid": key[0], "ended": pd.Timestamp(last, unit="ms"), "pid": [pid(p) for p in own], "value": session.best, "symbols": session.seen})
            return
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        tail, best, seen, last = state.get if state.exists else ("[]", "null", 0, 0)
        session = Session(own, matrix, json.loads(tail), json.loads(best), seen)
        session.add(int(s) for s in rows["sym"])
        last = max(last, int(rows["ts"].max().timestamp() * 1000))
        state.update((json.dumps(session.tail), json.dumps(session.best), session.seen, last))
        state.setTimeoutTimestamp(max(last + gap_ms, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(columns=["sid", "ended", "pid", "value", "symbols"])

    marked = events.withWatermark("ts", late)
    return marked.groupBy("sid").applyInPandasWithState(step, CLOSED, "tail string, best string, seen long, last long", "append", GroupStateTimeout.EventTimeTimeout)
