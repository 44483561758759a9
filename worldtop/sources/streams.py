"""Dense positions, generated streams and replayed files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from worldtop.sources.shared import kept


def dense_seq(df: DataFrame, order: list[str], by: str | None = None, name: str = "seq", keep: list[str] | None = None) -> DataFrame:
    """Number rows 1, 2, 3 ... by a total order, within each value of `by`, without one task seeing them all; keep: the columns to go on.

    Range partitions are numbered on their own; the rows that each has of a key are counted, and the sums of
    the partitions before it are added.
    """
    keys = [by] if by else []
    columns = df.columns if keep is None else keep
    # Range-partitioned into as many parts as shuffles have, and written once so that both passes see the same parts.
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = df.repartitionByRange(parts, *keys, *order).sortWithinPartitions(*keys, *order)
    # Ids rise by one from row to row of a part, where each key's rows are together.
    numbered = kept(placed.select(*dict.fromkeys([*columns, *keys]), F.spark_partition_id().alias("dense_part_"), F.monotonically_increasing_id().alias("dense_id_")))
    counts = numbered.groupBy("dense_part_", *keys).agg(F.count("*").alias("n"), F.min("dense_id_").alias("dense_first_"))
    before = W.partitionBy(*keys).orderBy("dense_part_").rowsBetween(W.unboundedPreceding, -1) if keys else W.orderBy("dense_part_").rowsBetween(W.unboundedPreceding, -1)
    offsets = counts.withColumn("dense_offset_", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    small = F.broadcast(offsets) if not keys else offsets
    joined = numbered.join(small, ["dense_part_", *keys])
    return joined.withColumn(name, F.col("dense_id_") - F.col("dense_first_") + 1 + F.col("dense_offset_")).select(*columns, name)


def synthetic(spark: SparkSession, n: int, seed: int = 1) -> DataFrame:
    """A stream of n rows with distinct scores in random order and uniform probabilities."""
    rows = spark.range(1, n + 1).select(F.col("id").alias("seq"), F.xxhash64("id", F.lit(seed)).cast("double").alias("score"), F.greatest(F.rand(seed), F.lit(1e-9)).alias("prob"))
    return rows.select(F.lit("all").alias("stream_key"), "seq", F.lit(None).cast("timestamp").alias("ts"), "score", "prob")


def replay(spark: SparkSession, path: str, schema: str, files_per_trigger: int = 1) -> DataFrame:
    """Parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
