"""Possible worlds, enumerated: the definition itself, for small sets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

MOST_ROWS = 14


def enumerate_worlds(rows: DataFrame, max_rows: int = MOST_ROWS) -> DataFrame:
    """world, seq, score, prob, i, present, weight: every world of at most max_rows rows, with each row's state."""
    n = rows.count()
    if n > max_rows:
        raise ValueError(f"{n} rows have too many worlds")
    ranked = rows.select("seq", "score", "prob", F.row_number().over(W.orderBy(F.desc("score"), "seq")).alias("i"))
    worlds = ranked.withColumn("world", F.explode(F.sequence(F.lit(0), F.lit((1 << n) - 1))))
    present = F.expr("shiftright(world, i - 1) & 1") == 1
    chance = F.when(F.col("present"), F.col("prob")).otherwise(1 - F.col("prob"))
    return worlds.withColumn("present", present).withColumn("weight", F.product(chance).over(W.partitionBy("world")))


def member_chances(rows: DataFrame, k: int, max_rows: int = MOST_ROWS) -> DataFrame:
    """seq, score, prob_topk, worlds: summed weight of the worlds in which each row is among the k best."""
    worlds = enumerate_worlds(rows, max_rows)
    place = F.sum(F.col("present").cast("int")).over(W.partitionBy("world").orderBy("i"))
    hit = worlds.withColumn("place", place).withColumn("counts", F.when(F.col("present") & (F.col("place") <= k), F.col("weight")).otherwise(0.0))
    return hit.groupBy("seq", "score").agg(F.sum("counts").alias("prob_topk"), F.count("*").alias("worlds"))
