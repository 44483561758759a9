"""Sliding windows over Structured Streaming: one synopsis for each stream key, in the state store.

Row windows take rows by dense positions.  Rows that come before their turn are held, in pieces of CHUNK positions that
are entries of a state map, until those between are there, however many; so answers are those of the batch path whatever
the trigger and the order of files, and a batch's rows never lie in memory together.  Rows at or below the last position
taken are late: dropped, counted, and told by late_rows.  Time windows hold rows until the watermark has passed their
tick and answer by event-time timers, so that an answer also changes when rows only expire.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from worldtop.model import RowWindow, TimeWindow
from worldtop.operators.static import ANSWERS, answer_columns, answer_schema
from worldtop.semantics import MostProbableK, Semantics
from worldtop.streaming.codec import dump, load
from worldtop.synopsis import synopsis

ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
#: Positions whose early rows are one entry of the state.
CHUNK = 1_024
LATE = "stream_key string, seq long, micros long, score double, prob double"
Arrived = tuple[int, int, float, float]


def arrivals(frame: pd.DataFrame) -> list[Arrived]:
    """Rows (seq, micros, score, prob) of a batch in order."""
    return sorted(zip(*(frame[c].tolist() for c in ("seq", "micros", "score", "prob")), strict=True))


def answered(out: list[tuple], sem: Semantics) -> pd.DataFrame:
    place, chance = ANSWERS[sem.name]
    return pd.DataFrame(out, columns=["stream_key", "window_end", place, "seq", "score", chance]).astype({"seq": "Int64"})


class WindowProcessor(StatefulProcessor):
    """Keeps a synopsis as a value of the key's state, and answers at every step-th position; or tells the late rows instead."""

    def __init__(self, sem: Semantics, window: RowWindow, method: str, step: int, changes: bool, tell_late: bool):
        self.sem, self.window, self.method, self.step, self.changes, self.tell_late = sem, window, method, step, changes, tell_late

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("synopsis", "body binary, late long")
        self.held = handle.getMapState("held", "chunk long", "body binary")

    def taken(self, chunk: int) -> list[Arrived]:
        """The early rows of a chunk, which go from the state."""
        if not self.held.containsKey((chunk,)):
            return []
        rows = pickle.loads(bytes(self.held.getValue((chunk,))[0]))
        self.held.removeKey((chunk,))
        return rows

    def hold(self, chunk: int, rows: list[Arrived]) -> None:
        if rows:
            self.held.updateValue((chunk,), (pickle.dumps(self.taken(chunk) + rows),))

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        body, late = self.state.get() if self.state.exists() else (None, 0)
        kept, last = load(bytes(body), self.method, self.window, self.sem) if body else (synopsis(self.method, self.window, self.sem), None)
        for frame in rows:
            out, dropped, chunks = [], [], {}
            for row in arrivals(frame):
                chunks.setdefault(row[0] // CHUNK, []).append(row) if row[0] > kept.seq else dropped.append(row)
            here = (kept.seq + 1) // CHUNK
            while ready := sorted(chunks.pop(here, []) + self.taken(here)):
                for at, row in enumerate(ready):
                    seq, micros, score, prob = row
                    if seq > kept.seq + 1:
                        self.hold(here, ready[at:])
                        break
                    if seq <= kept.seq:
                        dropped.append(row)
                        continue
                    kept.offer((-score, seq, prob, micros))
                    if not self.tell_late and seq >= self.window.rows and (self.changes or seq % self.step == 0):
                        answer = answer_columns(kept.answer())
                        if not self.changes or answer != last:
                            out += [(key[0], seq, *x) for x in answer]
                        last = answer
                if (kept.seq + 1) // CHUNK == here:
                    break
                here = (kept.seq + 1) // CHUNK
            for chunk, early in chunks.items():
                self.hold(chunk, early)
            late += len(dropped)
            if self.tell_late:
                yield pd.DataFrame([(key[0], *row) for row in dropped], columns=["stream_key", "seq", "micros", "score", "prob"])
            else:
                yield answered(out, self.sem)
        self.state.update((dump(kept, last), late))

    def close(self) -> None:
        pass


class TickProcessor(StatefulProcessor):
    """Holds rows by the tick that ends their interval; once the watermark has passed ticks, takes their rows and answers."""

    def __init__(self, sem: Semantics, window: TimeWindow, method: str, every: int):
        self.sem, self.window, self.method, self.every = sem, window, method, every

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.state = handle.getValueState("synopsis", "body binary, tick long")
        self.parts = handle.getMapState("parts", "tick long", "n long")
        self.held = handle.getMapState("held", "tick long, part long", "body binary")

    def wake(self, tick: int) -> None:
        self.handle.registerTimer(tick * self.every // 1000)

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        for frame in rows:
            ticks: dict[int, list[Arrived]] = {}
            for row in arrivals(frame):
                ticks.setdefault(-(-row[1] // self.every), []).append(row)
            for tick, part in ticks.items():
                n = self.parts.getValue((tick,))[0] if self.parts.containsKey((tick,)) else 0
                self.held.updateValue((tick, n), (pickle.dumps(part),))
                self.parts.updateValue((tick,), (n + 1,))
                if not n:
                    self.wake(tick)
        return iter(())

    def released(self, tick: int) -> list[Arrived]:
        """The rows of a tick's interval in order, which go from the state."""
        rows = []
        for part in range(self.parts.getValue((tick,))[0]):
            rows += pickle.loads(bytes(self.held.getValue((tick, part))[0]))
            self.held.removeKey((tick, part))
        self.parts.removeKey((tick,))
        return sorted(rows)

    def handleExpiredTimer(self, key: tuple, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        # The first timer of a batch does the work of all that have expired.
        passed = max(timerValues.getCurrentWatermarkInMs(), expiredTimerInfo.getExpiryTimeInMs()) * 1000 // self.every
        body, tick = self.state.get() if self.state.exists() else (None, None)
        kept = load(bytes(body), self.method, self.window, self.sem)[0] if body else synopsis(self.method, self.window, self.sem)
        out = []
        for filled in [*sorted(t for (t,) in list(self.parts.keys()) if t <= passed), None]:
            while tick is not None and tick < (passed + 1 if filled is None else filled):
                kept.lapse(tick * self.every)
                if not kept.current().rows:
                    tick = None
                    break
                out += [(key[0], tick * self.every, *x) for x in answer_columns(kept.answer())]
                tick += 1
            if filled is not None:
                for seq, micros, score, prob in self.released(filled):
                    kept.offer((-score, seq, prob, micros))
                tick = filled
        if tick is not None:
            self.wake(tick)
        self.state.update((dump(kept, None), tick))
        yield answered(out, self.sem)

    def close(self) -> None:
        pass


def keyed(rows: DataFrame, *more: str):
    return rows.select("stream_key", "seq", F.coalesce(F.unix_micros("ts"), F.lit(0)).alias("micros"), "score", "prob", *more).groupBy("stream_key")


def topk_stream(rows: DataFrame, sem: Semantics, window: RowWindow, method: str = "buffered_segments", step: int = 1, changes: bool = False) -> DataFrame:
    """Streaming answers of canonical streaming rows, whose seq counts each key's rows from 1; changes: at each position whose answer differs from the last one's."""
    return keyed(rows).transformWithStateInPandas(WindowProcessor(sem, window, method, step, changes, False), answer_schema(sem, "stream_key string", "window_end long"), "Append", "None")


def late_rows(rows: DataFrame) -> DataFrame:
    """The rows that topk_stream drops, as a stream: those whose position had been taken before they came."""
    # The kernel only follows positions here: a window of one row keeps next to nothing.
    return keyed(rows).transformWithStateInPandas(WindowProcessor(MostProbableK(1), RowWindow(1), "full_window", 1, False, True), LATE, "Append", "None")


def timed_stream(rows: DataFrame, sem: Semantics, window: TimeWindow, every_micros: int, delay: str, method: str = "buffered_segments") -> DataFrame:
    """Streaming answers of the last `window.micros` at every multiple of every_micros (whole milliseconds) at which it holds rows.

    An answer comes when the watermark, the latest ts less `delay`, has passed its tick; rows later than that are dropped by Spark,
    and rows without ts are left out.  Within a stream seq rises with ts.
    """
    if every_micros % 1000:
        raise ValueError("ticks must be whole milliseconds apart")
    marked = rows.where("ts is not null").withWatermark("ts", delay)
    return keyed(marked, "ts").transformWithStateInPandas(TickProcessor(sem, window, method, every_micros), answer_schema(sem, "stream_key string", "window_end long"), "Append", "EventTime")


def distinct_stream(rows: DataFrame, watermark: str) -> DataFrame:
    """Streaming rows without those that repeat a stream's position within the watermark's delay."""
    return rows.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["stream_key", "seq"])


def run_batches(answers: DataFrame, folder: str, write: Callable[[DataFrame, int], None]) -> None:
    """Run a streaming query over all there is and hand each micro-batch, with its number, to write; a batch may come again after a failure."""
    answers.writeStream.foreachBatch(write).option("checkpointLocation", f"{folder}/checkpoint").outputMode("append").trigger(availableNow=True).start().awaitTermination()


def use_rocksdb(spark: SparkSession) -> None:
    """Keep streaming state in RocksDB, which the processor needs."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKSDB)


def run_once(answers: DataFrame, folder: str) -> DataFrame:
    """Run a streaming query over all there is, into Parquet under folder, and read the result."""
    query = answers.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/checkpoint").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    return answers.sparkSession.read.schema(answers.schema).parquet(f"{folder}/out")
