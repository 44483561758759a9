"""SQL surface: a table function for answers, an aggregate, and probability models as vectorised functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult
from pyspark.sql import types as T

from worldtop.model import RowWindow
from worldtop.operators.static import compact_set
from worldtop.semantics import semantics
from worldtop.synopsis import synopsis


class UncertainTopK:
    """uncertain_topk(table => TABLE(t) PARTITION BY key ORDER BY (seq), k => 5, semantics => 'member', w => 100).

    The answer of the last w rows of each partition.  The table has columns seq, score and prob.
    """

    def __init__(self) -> None:
        self.state = None

    @staticmethod
    def analyze(table: AnalyzeArgument, k: AnalyzeArgument, semantics: AnalyzeArgument, w: AnalyzeArgument) -> AnalyzeResult:
        kinds = {"stream_key": T.StringType(), "place": T.IntegerType(), "seq": T.LongType(), "score": T.DoubleType(), "chance": T.DoubleType()}
        return AnalyzeResult(T.StructType([T.StructField(name, kind) for name, kind in kinds.items()]))

    def eval(self, table, k, semantics_name, w):
        if self.state is None:
            self.state, self.key = synopsis("buffered_segments", RowWindow(w), semantics(semantics_name, k)), str(table["stream_key"])
        self.state.offer((-table["score"], table["seq"], table["prob"], 0))

    def terminate(self):
        for place, row, chance in self.state.answer() if self.state else ():
            yield self.key, place, row[1] if row else None, -row[0] if row else None, chance if row else None


def register(spark: SparkSession) -> None:
    """Make uncertain_topk known to SQL."""
    spark.udtf.register("uncertain_topk", F.udtf(UncertainTopK))


def topk_udaf(rows: DataFrame, k: int) -> DataFrame:
    """stream_key and the seqs of the k most probable members, by a grouped aggregate function over each stream's compact set."""

    @F.pandas_udf("array<long>")
    def members(seq: pd.Series, score: pd.Series, prob: pd.Series) -> list:
        found = semantics("member", k).answer(sorted(zip((-score).tolist(), seq.tolist(), prob.tolist(), [0] * len(seq), strict=True)))
        return [row[1] for _, row, _ in found]

    return compact_set(rows, semantics("member", k)).groupBy("stream_key").agg(members("seq", "score", "prob").alias("seqs"))


@F.pandas_udf(T.DoubleType())
def recency_prob(age_hours: pd.Series) -> pd.Series:
    """A probability that halves every 48 hours, at least 0.001."""
    return (0.5 ** (age_hours / 48)).clip(lower=0.001)
