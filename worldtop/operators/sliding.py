"""Answers and state of sliding windows over batch tables.

A stream is cut into slices of positions (or of time); each slice also gets the rows before it that its
first window reaches back to, or, where nothing ever leaves, the compact set of all before it.  Slices are sorted by position and run through one kernel each, so that memory is
the synopsis's and a long stream uses the whole cluster.
"""

from __future__ import annotations

import time
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from worldtop.compact import CompactSet, build, merge
from worldtop.model import RowWindow, TimeWindow, Unbounded, Window
from worldtop.operators.static import ANSWERS, answer_columns, answer_schema, grouped_sets
from worldtop.plans.choose import choose_method
from worldtop.semantics import Semantics
from worldtop.synopsis import synopsis

#: Positions in a slice of a stream whose rows never leave.
UNBOUNDED_SLICE = 100_000
METRICS = ("rows_stored", "cells", "space_bytes", "sets")
COUNTERS = ("rows", "nanos", "builds", "cells_computed", "touched", "merges", "collapses", "flushes", "rebuilds", "doublings", "halvings", "switches")


def sliced(rows: DataFrame, window: Window, size: int) -> DataFrame:
    """Canonical rows with `slice` and `own` (false for a slice's warm-up rows); size: rows, or microseconds."""
    at = F.unix_micros("ts") if isinstance(window, TimeWindow) else F.col("seq") - 1
    reach = window.micros if isinstance(window, TimeWindow) else window.rows - 1
    first = F.expr("cast(floor(at_ / size_) as long)")
    rows = rows.withColumns({"at_": at, "size_": F.lit(size)}).withColumn("home_", first)
    last = F.expr(f"cast(floor((at_ + {reach}) / size_) as long)")
    spread = rows.withColumn("slice", F.explode(F.sequence(F.col("home_"), last)))
    return spread.withColumn("own", F.col("slice") == F.col("home_")).drop("at_", "size_", "home_")


def prefixed(rows: DataFrame, sem: Semantics, size: int) -> DataFrame:
    """Canonical rows with `slice` and `own`; each slice is headed by the compact set of all rows before it, which stands for them.

    Slices are reduced to their compact sets first; one task then merges a stream's sets in order, so it sees only those.
    """
    cut = rows.withColumn("slice", F.expr(f"cast(floor((seq - 1) / {size}) as long)"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, before, own, admitted = None, build((), sem), [], False
        for batch in batches:
            out = []
            for stream, piece, full, seq, score, prob in zip(*(batch[c].to_pylist() for c in ("stream_key", "slice", "admitted", "seq", "score", "prob")), strict=True):
                if (stream, piece) != key:
                    merged = merge(before, CompactSet(tuple(sorted(own)), admitted, 0), sem)
                    before = merged if key and key[0] == stream else build((), sem)
                    key, own, admitted = (stream, piece), [], full
                    out += [(stream, piece, r[1], -r[0], r[2]) for r in before.rows]
                own.append((-score, seq, prob, 0))
            kinds = (pa.string(), pa.int64(), pa.int64(), pa.float64(), pa.float64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(list(zip(*out, strict=True)) or [()] * 5, kinds, strict=True)], names=["stream_key", "slice", "seq", "score", "prob"])

    sets = grouped_sets(cut, sem, "slice").repartition("stream_key").sortWithinPartitions("stream_key", "slice", "seq")
    heads = sets.mapInArrow(run, "stream_key string, slice long, seq long, score double, prob double")
    return cut.withColumn("own", F.lit(True)).unionByName(heads.withColumns({"own": F.lit(False), "ts": F.lit(None).cast("timestamp")}))


def runs(rows: DataFrame, sem: Semantics, window: Window, method: str, slice_size: int, due, emit, schema: str, ticks: int | None = None) -> DataFrame:
    """Run a kernel over each slice; emit(state, end) gives rows where due(row) says so, or at every tick."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, state, names, next_tick = None, None, [f.split()[0] for f in schema.split(", ")], None

        def lapsed(limit: int) -> list[tuple]:
            """Answers at all ticks before limit at which the window holds rows."""
            nonlocal next_tick
            found = []
            while next_tick < limit:
                state.lapse(next_tick)
                if state.current().rows:
                    found += [(key[0], *x) for x in emit(state, next_tick)]
                    next_tick += ticks
                else:
                    next_tick = -(-limit // ticks) * ticks
            return found

        for batch in batches:
            out = []
            columns = (batch[c].to_pylist() for c in ("stream_key", "slice", "own", "seq", "micros", "score", "prob"))
            for stream, piece, own, seq, micros, score, prob in zip(*columns, strict=True):
                if (stream, piece) != key:
                    if state is not None and ticks:
                        out += lapsed((key[1] + 1) * slice_size)
                    key, state, next_tick = (stream, piece), synopsis(method, window, sem), None
                if ticks:
                    if next_tick is None:
                        next_tick = -(-max(micros, piece * slice_size) // ticks) * ticks
                    out += lapsed(micros)
                began = time.perf_counter_ns()
                state.offer((-score, seq, prob, micros))
                state.counts["nanos"] += time.perf_counter_ns() - began
                if not ticks and own and due(seq):
                    out += [(stream, *x) for x in emit(state, seq)]
            yield arrow(out, names)
        if state is not None and ticks:
            yield arrow(lapsed((key[1] + 1) * slice_size), names)

    def arrow(out: list[tuple], names: list[str]) -> pa.RecordBatch:
        kinds = {"string": pa.string(), "long": pa.int64(), "int": pa.int32(), "double": pa.float64()}
        fields = [f.split() for f in schema.split(", ")]
        columns = list(zip(*out, strict=True)) or [()] * len(fields)
        return pa.RecordBatch.from_arrays([pa.array(c, kinds[k]) for c, (_, k) in zip(columns, fields, strict=True)], names=names)

    spread = prefixed(rows, sem, slice_size) if isinstance(window, Unbounded) else sliced(rows, window, slice_size)
    placed = spread.repartition("stream_key", "slice").sortWithinPartitions("stream_key", "slice", "seq")
    micros = F.coalesce(F.unix_micros("ts"), F.lit(0)).alias("micros")
    return placed.select("stream_key", "slice", "own", "seq", micros, "score", "prob").mapInArrow(run, schema)


def slice_size(window: Window, slice_rows: int | None) -> int:
    if isinstance(window, TimeWindow):
        return slice_rows or window.micros * 4
    return slice_rows or (max(10 * window.rows, 2_000) if isinstance(window, RowWindow) else UNBOUNDED_SLICE)


def sliding_topk(rows: DataFrame, sem: Semantics, window: Window, method: str = "auto", step: int = 1, slice_rows: int | None = None, emit_partial: bool = False) -> DataFrame:
    """The answer of the window at every step-th position of each stream (the window's first full one on).

    seq must be dense in each stream for a row window.  Columns: stream_key, window_end, then the answer's.
    """
    least = 0 if emit_partial or not isinstance(window, RowWindow) else window.rows
    method = choose_method(getattr(window, "rows", 1 << 40), sem.k) if method == "auto" else method
    place, chance = ANSWERS[sem.name]
    schema = answer_schema(sem, "stream_key string", "window_end long")
    return runs(rows, sem, window, method, slice_size(window, slice_rows), lambda seq: seq % step == 0 and seq >= least, lambda state, end: [(end, *x) for x in answer_columns(state.answer())], schema)


def timed_topk(rows: DataFrame, sem: Semantics, window: TimeWindow, every_micros: int, method: str = "buffered_segments", slices: int = 4) -> DataFrame:
    """The answer of the last `window.micros` at every multiple of every_micros at which it holds rows; window_end in microseconds."""
    schema = answer_schema(sem, "stream_key string", "window_end long")
    size = -(-window.micros * slices // every_micros) * every_micros
    return runs(rows, sem, window, method, size, None, lambda state, end: [(end, *x) for x in answer_columns(state.answer())], schema, every_micros)


def state_metrics(rows: DataFrame, sem: Semantics, window: Window, method: str, step: int, slice_rows: int | None = None) -> DataFrame:
    """What a method stores at every step-th full window: method, k, w, window_end, rows, cells, bytes, sets."""
    w = getattr(window, "rows", 0)
    schema = "stream_key string, method string, k int, w long, window_end long, rows_stored long, cells long, space_bytes long, sets int"
    return runs(rows, sem, window, method, slice_size(window, slice_rows), lambda seq: seq % step == 0 and seq >= w, lambda state, end: [(method, sem.k, w, end, *(state.metrics()[m] for m in METRICS))], schema)


def work_counters(rows: DataFrame, sem: Semantics, window: Window, method: str, slice_rows: int | None = None) -> DataFrame:
    """method, k, w and the work done: kernels' counters at the last row of each slice, summed over slices.

    Warm-up rows count too, as the work on them is done.  nanos is the time that rows took, without answers.
    """
    w = getattr(window, "rows", 0)
    size = slice_size(window, slice_rows)
    schema = "stream_key string, window_end long, " + ", ".join(f"{c} long" for c in COUNTERS)
    ends = rows.groupBy("stream_key").agg(F.max("seq").alias("end_"))
    marked = rows.join(F.broadcast(ends), "stream_key")
    top = marked.agg(F.max("end_")).first()[0] or 0
    out = runs(rows, sem, window, method, size, lambda seq: seq % size == 0 or seq == top, lambda state, end: [(end, *(state.counts[c] for c in COUNTERS))], schema)
    return out.groupBy().agg(*[F.sum(c).alias(c) for c in COUNTERS]).select(F.lit(method).alias("method"), F.lit(sem.k).alias("k"), F.lit(w).cast("long").alias("w"), *COUNTERS)


def answer_array(answers: DataFrame, place: str, chance: str) -> DataFrame:
    """One row for each window: stream_key, window_end, answer (an array of structs in order)."""
    item = F.struct(F.col(place).alias("place"), "seq", F.round(chance, 9).alias("chance"))
    return answers.groupBy("stream_key", "window_end").agg(F.array_sort(F.collect_list(item)).alias("answer"))


def changes(answers: DataFrame, place: str = "position", chance: str = "prob_topk", ids_only: bool = True) -> DataFrame:
    """stream_key, window_end, seqs of the windows whose answer differs from the one before (ids_only: in its rows)."""
    arrays = answer_array(answers, place, chance).withColumn("seqs", F.transform("answer", lambda x: x["seq"]))
    compared: Column = F.col("seqs") if ids_only else F.col("answer")
    order = W.partitionBy("stream_key").orderBy("window_end")
    return arrays.withColumn("before", F.lag(compared).over(order)).where(~compared.eqNullSafe(F.col("before"))).select("stream_key", "window_end", F.concat_ws(",", F.col("seqs").cast("array<string>")).alias("seqs"))
