"""Uncertain data: the canonical schema, how tables map to it, and windows."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: What every method consumes.  Rank order is score descending, then seq ascending; (stream_key, seq) is unique.
UNCERTAIN = T.StructType(
    [
        T.StructField("stream_key", T.StringType()),
        T.StructField("seq", T.LongType()),
        T.StructField("ts", T.TimestampType()),
        T.StructField("score", T.DoubleType()),
        T.StructField("prob", T.DoubleType()),
    ]
)
COLUMNS = UNCERTAIN.fieldNames()


@dataclass(frozen=True)
class UncertainSpec:
    """Expressions (Column or SQL text) for the canonical columns of a table."""

    seq: Column | str
    score: Column | str
    prob: Column | str
    ts: Column | str = "cast(null as timestamp)"
    stream_key: Column | str = "'all'"

    def apply(self, df: DataFrame, *, strict: bool = False) -> DataFrame:
        """Canonical rows of df that are valid; with strict, an invalid row fails the query instead."""
        rows = df.select(*[(F.expr(e) if isinstance(e := getattr(self, f.name), str) else e).cast(f.dataType).alias(f.name) for f in UNCERTAIN.fields])
        if strict:
            return rows.where(F.when(valid(), F.lit(True)).otherwise(F.raise_error(F.lit("invalid uncertain row")).cast("boolean")))
        return rows.where(valid())


def valid() -> Column:
    """A row counts if its probability is over 0 and at most 1, and score and seq are known."""
    score, prob = F.col("score"), F.col("prob")
    return F.coalesce((prob > 0) & (prob <= 1) & ~F.isnan(prob) & ~F.isnan(score) & F.col("seq").isNotNull() & score.isNotNull(), F.lit(False))


def quarantine(df: DataFrame, spec: UncertainSpec) -> DataFrame:
    """The rows of df that spec.apply leaves out, in canonical columns."""
    rows = df.select(*[(F.expr(e) if isinstance(e := getattr(spec, f.name), str) else e).cast(f.dataType).alias(f.name) for f in UNCERTAIN.fields])
    return rows.where(~valid())


@dataclass(frozen=True)
class RowWindow:
    """The newest `rows` rows."""

    rows: int

    def dead(self, row: tuple, seq: int, ts: int) -> bool:
        return row[1] <= seq - self.rows


@dataclass(frozen=True)
class TimeWindow:
    """Rows that are younger than `micros` microseconds."""

    micros: int

    def dead(self, row: tuple, seq: int, ts: int) -> bool:
        return row[3] <= ts - self.micros


@dataclass(frozen=True)
class Unbounded:
    """All rows so far."""

    def dead(self, row: tuple, seq: int, ts: int) -> bool:
        return False


Window = RowWindow | TimeWindow | Unbounded
