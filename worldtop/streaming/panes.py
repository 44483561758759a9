"""Compact sets of tumbling panes, merged into hopping windows; session sizes; late rows."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldtop.compact import build
from worldtop.operators.static import ANSWERS, answer_columns, answer_schema, grouped_sets, tuples
from worldtop.semantics import Semantics


def pane_sets(rows: DataFrame, sem: Semantics, pane_micros: int) -> DataFrame:
    """stream_key, pane (number), seq, score, prob: the compact set of each tumbling pane, merged from those of partitions."""
    keyed = rows.withColumn("pane", F.floor(F.unix_micros("ts") / F.lit(pane_micros)).cast("long")).where("pane is not null")
    return grouped_sets(keyed, sem, "pane").drop("admitted")


def hopping_topk(rows: DataFrame, sem: Semantics, pane_micros: int, panes: int) -> DataFrame:
    """Answers of windows of so many panes, one for each pane they end with: window_end is that pane's number."""
    sets = pane_sets(rows, sem, pane_micros)
    spread = sets.withColumn("window_end", F.explode(F.sequence(F.col("pane"), F.col("pane") + panes - 1)))
    place, chance = ANSWERS[sem.name]

    def run(table: pa.Table) -> pa.Table:
        found = answer_columns(sem.answer(list(build(sorted(tuples(table)), sem).rows)))
        columns = list(zip(*found, strict=True)) or [()] * 4
        heads = [pa.array([table[c][0].as_py()] * len(found), k) for c, k in (("stream_key", pa.string()), ("window_end", pa.int64()))]
        kinds = (pa.int32(), pa.int64(), pa.float64(), pa.float64())
        return pa.table([*heads, *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=["stream_key", "window_end", place, "seq", "score", chance])

    last = rows.groupBy("stream_key").agg(F.floor(F.unix_micros(F.max("ts")) / F.lit(pane_micros)).cast("long").alias("last_pane"))
    within = spread.join(F.broadcast(last), "stream_key").where("window_end <= last_pane").drop("last_pane", "pane")
    return within.groupBy("stream_key", "window_end").applyInArrow(run, answer_schema(sem, "stream_key string", "window_end long"))
