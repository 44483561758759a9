"""Connected components of an edge table, by alternating large-star and small-star steps."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldtop.llm.shared import Workspace

#: Edges that one task may join by itself, 4 MB of ids; more are joined in steps.
ONE_TASK = 250_000


def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Components of all edges that come, by union-find."""
    above: dict[int, int] = {}

    def root(x: int) -> int:
        while above.setdefault(x, x) != x:
            above[x] = above[above[x]]
            x = above[x]
        return x

    for batch in batches:
        for a, b in zip(batch["a"].to_pylist(), batch["b"].to_pylist(), strict=True):
            a, b = root(a), root(b)
            above[max(a, b)] = min(a, b)
    ids = list(above)
    yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([root(x) for x in ids], pa.int64())], names=["id", "label"])


def components(edges: DataFrame, work: Workspace, name: str, max_steps: int = 60) -> DataFrame:
    """(id, label) of every end of an edge (a, b): the smallest id that it reaches.

    Up to ONE_TASK edges are joined by one task; otherwise in steps.  Every step is written and read back; a vertex's edges are only ever reduced to a minimum or joined with
    one, so no neighbourhood is gathered in one place.
    """
    ends = edges.select("a", "b").where("a <> b").distinct()
    ends = work.keep(ends, f"{name}-edges")
    if ends.count() <= ONE_TASK:
        return ends.coalesce(1).mapInArrow(joined, "id long, label long")
    now = work.keep(ends.select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("u")).distinct(), f"{name}-0")
    before = None
    for step in range(1, max_steps + 1):
        # Large star: every larger neighbour of v goes to the smallest of v's neighbours and v.
        both = now.select("v", "u").unionByName(now.select(F.col("u").alias("v"), F.col("v").alias("u")))
        least = both.groupBy("v").agg(F.least(F.min("u"), F.col("v")).alias("m"))
        large = both.where("u > v").join(least, "v").select(F.col("u").alias("v"), F.col("m").alias("u")).distinct()
        # Small star: every smaller neighbour of v, and v, go to the smallest of them.
        low = large.groupBy("v").agg(F.min("u").alias("m"))
        small = large.join(low, "v").select(F.col("u").alias("v"), F.col("m").alias("u")).unionByName(low.select("v", F.col("m").alias("u")))
        after = work.keep(small.where("v <> u").distinct(), f"{name}-{step}")
        state = after.agg(F.count("*").alias("n"), F.sum(F.xxhash64("v", "u").cast("decimal(38,0)")).alias("h")).first()
        work.drop(f"{name}-{step - 1}")
        now = after
        if state == before:
            break
        before = state
    else:
        raise RuntimeError(f"components have not settled after {max_steps} steps")
    return now.select(F.col("v").alias("id"), F.col("u").alias("label")).unionByName(now.select(F.col("u").alias("id"), F.col("u").alias("label")).distinct())
