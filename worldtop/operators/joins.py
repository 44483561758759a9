"""Joins that Spark has no operator for: as-of and band joins, as equi-joins and windows over buckets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof(rows: DataFrame, marks: DataFrame, at: str, bucket: int) -> DataFrame:
    """rows with `latest`: the greatest mark at or before their `at`; marks has one column, of the same name.

    Time is cut into buckets.  A row takes the last mark of its own bucket before it, else the last mark of an
    earlier bucket; only one line for each bucket that has marks is ordered across buckets.
    """
    both = rows.withColumn("asof_mark_", F.lit(None).cast("long")).unionByName(marks.select(at, F.col(at).cast("long").alias("asof_mark_")).dropDuplicates([at]), allowMissingColumns=True)
    both = both.withColumns({"asof_bucket_": F.floor(F.col(at) / bucket), "asof_row_": F.col("asof_mark_").isNull()})
    order = W.partitionBy("asof_bucket_").orderBy(at, "asof_row_").rowsBetween(W.unboundedPreceding, 0)
    inside = both.withColumn("asof_own_", F.last("asof_mark_", ignorenulls=True).over(order)).where("asof_row_")
    tops = marks.groupBy(F.floor(F.col(at) / bucket).alias("asof_bucket_")).agg(F.max(at).cast("long").alias("top"))
    # Every bucket from the first mark on learns the last mark before it from the next bucket with marks.
    spans = tops.select("top", F.col("asof_bucket_").alias("from_"), F.lead("asof_bucket_").over(W.orderBy("asof_bucket_")).alias("to_"))
    last = rows.agg(F.floor(F.max(at) / bucket).alias("end_"))
    filled = spans.join(F.broadcast(last)).select(F.col("top").alias("asof_before_"), F.explode(F.sequence(F.col("from_") + 1, F.greatest(F.coalesce("to_", "end_"), F.col("from_") + 1))).alias("asof_bucket_"))
    out = inside.join(filled, "asof_bucket_", "left").withColumn("latest", F.coalesce("asof_own_", "asof_before_"))
    return out.select(*rows.columns, "latest")


def band(rows: DataFrame, at: str, ends: DataFrame, end: str, width: int) -> DataFrame:
    """Pairs of ends and the rows with end - width < at <= end, through buckets of the band's width."""
    placed = rows.withColumn("band_bucket_", F.floor(F.col(at) / width))
    spread = ends.withColumn("band_bucket_", F.explode(F.array(F.floor(F.col(end) / width), F.floor(F.col(end) / width) - 1)))
    return placed.join(spread, "band_bucket_").where((F.col(at) > F.col(end) - width) & (F.col(at) <= F.col(end))).drop("band_bucket_")
