"""Top-k of whole tables: compact sets of partitions, merged."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldtop.compact import build, insert_many, merge
from worldtop.semantics import AllOf, Answer, MostProbableK, Row, Semantics

PARTIAL = "stream_key string, part int, admitted boolean, seq long, score double, prob double"
ANSWERS = {
    "member": ("position", "prob_topk"),
    "threshold": ("position", "prob_topk"),
    "rank_winner": ("rank_no", "prob_rank"),
    "vector": ("position", "prob_vector"),
}
#: Partial sets of a key are merged in as many groups first.
FAN = 16
#: Best rows of a stream that prefix_topk reads at most.
MOST_READ = 16_384


def answer_schema(sem: Semantics, *before: str) -> str:
    place, chance = ANSWERS[sem.name]
    return ", ".join([*before, f"{place} int, seq long, score double, {chance} double"])


def answer_columns(found: Answer) -> list[tuple]:
    return [(place, row[1] if row else None, -row[0] if row else None, chance if row else None) for place, row, chance in found]


def tuples(table: pa.Table | pa.RecordBatch) -> list[tuple]:
    """Rows in the kernels' form."""
    return [(-s, q, p, 0) for s, q, p in zip(*(table[c].to_pylist() for c in ("score", "seq", "prob")), strict=True)]


class Growing:
    """Compact set of rows that come in batches; rows that have none yet wait, and are tried when twice as many are there."""

    def __init__(self, sem: Semantics):
        self.sem, self.set, self.waiting, self.tried = sem, build((), sem), [], 0

    def least(self) -> float:
        """Score under which a row changes nothing."""
        if not self.set.admitted:
            return -math.inf
        return -self.set.rows[-1][0] if self.set.rows else math.inf

    def add(self, rows: list[Row]) -> None:
        if self.set.admitted:
            self.set = insert_many(self.set, rows, self.sem)
            return
        self.waiting += rows
        if len(self.waiting) >= 2 * max(self.tried, 32):
            self.settle()

    def settle(self) -> None:
        self.waiting.sort()
        made = build(self.waiting, self.sem)
        self.tried = len(self.waiting)
        if made.admitted:
            self.set, self.waiting = made, []

    def rows(self) -> list[Row]:
        if self.waiting and self.tried < len(self.waiting):
            self.settle()
        return list(self.set.rows) if self.set.admitted else self.waiting


def partial_sets(rows: DataFrame, sem: Semantics) -> DataFrame:
    """Of each partition and stream, the rows of its compact set; all its rows if it has none.

    Rows under the last member of their stream's set are left out batch by batch, before they become Python objects.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets: dict[str, Growing] = {}
        part = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            part = batch["part"][0].as_py()
            keys = batch["stream_key"].dictionary_encode(null_encoding="encode")
            names, codes = keys.dictionary.to_pylist(), keys.indices.to_numpy()
            score, seq, prob = (batch[c].to_numpy() for c in ("score", "seq", "prob"))
            least = np.array([sets[n].least() if n in sets else -math.inf for n in names])
            at = np.flatnonzero(score >= least[codes])
            at = at[np.argsort(codes[at], kind="stable")]
            for own in np.split(at, np.flatnonzero(np.diff(codes[at])) + 1):
                if len(own):
                    new = list(zip((-score[own]).tolist(), seq[own].tolist(), prob[own].tolist(), [0] * len(own), strict=True))
                    sets.setdefault(names[codes[own[0]]], Growing(sem)).add(new)
        out = [(key, part % FAN, s.set.admitted, r[1], -r[0], r[2]) for key, s in sets.items() for r in s.rows()]
        columns = list(zip(*out, strict=True)) or [()] * 6
        kinds = (pa.string(), pa.int32(), pa.bool_(), pa.int64(), pa.float64(), pa.float64())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["stream_key", "part", "admitted", "seq", "score", "prob"])

    return rows.select("stream_key", "seq", "score", "prob", F.spark_partition_id().alias("part")).mapInArrow(run, PARTIAL)


def merged(parts: DataFrame, sem: Semantics) -> DataFrame:
    """Compact set rows of each (stream, part), from rows of several partial sets of it."""

    def run(table: pa.Table) -> pa.Table:
        out = build(sorted(tuples(table)), sem)
        rows = [(table["stream_key"][0].as_py(), table["part"][0].as_py(), out.admitted, r[1], -r[0], r[2]) for r in out.rows]
        kinds = (pa.string(), pa.int32(), pa.bool_(), pa.int64(), pa.float64(), pa.float64())
        return pa.table([pa.array(c, k) for c, k in zip(list(zip(*rows, strict=True)) or [()] * 6, kinds, strict=True)], names=["stream_key", "part", "admitted", "seq", "score", "prob"])

    return parts.groupBy("stream_key", "part").applyInArrow(run, PARTIAL)


def compact_set(rows: DataFrame, sem: Semantics) -> DataFrame:
    """stream_key, admitted, seq, score, prob of each stream's compact set, of canonical rows."""
    first = merged(partial_sets(rows, sem), sem)
    return merged(first.withColumn("part", F.lit(0)), sem).drop("part")


def grouped_sets(rows: DataFrame, sem: Semantics, group: str) -> DataFrame:
    """stream_key, group, admitted, seq, score, prob: the compact set of each stream's rows of each group, a column of longs."""
    named = rows.withColumn("stream_key", F.concat_ws(":", F.col(group).cast("string"), "stream_key"))
    stream = F.expr("if(locate(':', stream_key) > 0, substring(stream_key, locate(':', stream_key) + 1), null)")
    return compact_set(named, sem).select(stream.alias("stream_key"), F.substring_index("stream_key", ":", 1).cast("long").alias(group), "admitted", "seq", "score", "prob")


def topk(rows: DataFrame, sem: Semantics) -> DataFrame:
    """The answer for each stream of canonical rows; see FIXTURES for its columns.

    Each partition keeps one compact set for each stream and ships its rows; sets are merged in FAN groups, then
    in one.  A stream that admits no compact set ships all its rows, as its answer needs them.
    """

    def run(table: pa.Table) -> pa.Table:
        found = answer_columns(sem.answer(sorted(tuples(table))))
        columns = list(zip(*found, strict=True)) or [()] * 4
        place, chance = ANSWERS[sem.name]
        kinds = (pa.int32(), pa.int64(), pa.float64(), pa.float64())
        return pa.table([pa.array([table["stream_key"][0].as_py()] * len(found), pa.string()), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=["stream_key", place, "seq", "score", chance])

    return merged(partial_sets(rows, sem), sem).groupBy("stream_key").applyInArrow(run, answer_schema(sem, "stream_key string"))


def prefix_topk(rows: DataFrame, sem: Semantics, start: int = 64) -> DataFrame:
    """The answer of a single stream by reading its best rows only: twice as many until they admit a set.

    Up to MOST_READ rows come to the driver; a stream that needs more is answered by topk.
    """
    m = start
    while m <= MOST_READ:
        best = rows.orderBy(F.desc("score"), "seq").limit(m)
        got = [(-r["score"], r["seq"], r["prob"], 0) for r in best.collect()]  # m rows
        made = build(got, sem)
        if made.admitted or len(got) < m:
            out = [("all", *x) for x in answer_columns(sem.answer(list(made.rows)))]
            return rows.sparkSession.createDataFrame(out, answer_schema(sem, "stream_key string"))
        m *= 2
    return topk(rows.withColumn("stream_key", F.lit("all")), sem)


def compact_sizes(rows: DataFrame, ks: tuple[int, ...]) -> DataFrame:
    """k, compact_size: rows in the most-probable-members compact set of a single stream for each k, in one pass."""
    kept = merged(merged(partial_sets(rows, AllOf(tuple(map(MostProbableK, ks)))), AllOf(tuple(map(MostProbableK, ks)))).withColumn("part", F.lit(0)), AllOf(tuple(map(MostProbableK, ks))))

    def run(table: pa.Table) -> pa.Table:
        found = sorted(tuples(table))
        return pa.table({"k": pa.array(ks, pa.int32()), "compact_size": pa.array([len(build(found, MostProbableK(k)).rows) for k in ks], pa.int64())})

    return kept.groupBy("stream_key").applyInArrow(run, "k int, compact_size long")


def with_payload(answers: DataFrame, payload: DataFrame, on: str = "seq") -> DataFrame:
    """Answer rows with the columns of the rows they name; answers are small and travel to the payload."""
    return payload.join(F.broadcast(answers), on)


__all__ = ["answer_columns", "answer_schema", "compact_set", "compact_sizes", "grouped_sets", "merge", "partial_sets", "prefix_topk", "topk", "with_payload"]
