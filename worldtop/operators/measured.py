"""What methods store and do over batch tables: many settings side by side in one pass, by the JVM's kernels."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from worldtop.kernels import measure
from worldtop.model import RowWindow
from worldtop.operators.sliding import COUNTERS, METRICS, slice_size, sliced
from worldtop.semantics import Semantics


@dataclass(frozen=True)
class Setting:
    """A method for an answer over a window of rows; slice_rows as in state_metrics."""

    method: str
    sem: Semantics
    w: int
    slice_rows: int | None = None

    @property
    def size(self) -> int:
        return slice_size(RowWindow(self.w), self.slice_rows)

    def text(self) -> str:
        return f"{self.method},{self.sem.name},{self.sem.k},{getattr(self.sem, 'tau', 0.0)!r},{self.w}"

    def twin(self) -> Setting:
        """The set queue that builds the sets of a queue of their changes."""
        return replace(self, method="set_queue")


def named(spark: SparkSession, settings: list[Setting]) -> DataFrame:
    """setting (its place in the list), method, k, w, tau."""
    return spark.createDataFrame([(i, s.method, s.sem.k, s.w, getattr(s.sem, "tau", None)) for i, s in enumerate(settings)], "setting int, method string, k int, w long, tau double")


#: With fewer slices than this, the settings of a slice run in tasks of their own.
FEW_SLICES = 64
#: Tasks for each core at least: with hardly more tasks than cores, most cores wait for the last few.
TASKS_A_CORE = 4


def texts(settings: list[Setting], alone: bool) -> str:
    """Settings as the kernels read them; unless alone, a queue of changes names the set queue among them that stands for it."""
    out = [s.text() for s in settings]
    for i, s in enumerate(settings):
        if not alone and s.method == "delta_queue" and s.twin() in settings:
            out[i] += f",{settings.index(s.twin())}"
    return ";".join(out)


def measured(rows: DataFrame, settings: list[Setting], step: int, n: int | None = None, timed: bool = True) -> DataFrame:
    """stream_key, setting, total, window_end and, where total, COUNTERS at the end of each slice; else METRICS at every step-th full window.

    Slices, warm-up rows and counts are those of state_metrics and work_counters.  Settings with slices of one size share a pass:
    a slice gets the warm-up rows of its longest window, and shorter ones begin later.  Where the number of rows n is told and makes
    few slices, each setting gets its own copy of them, for the cluster to be used; of a single stream, slices are shuffled once, and
    each setting reads and sorts each by seq alone in a task of its own.  nanos is the JVM's time.

    Where time is not asked for, nanos is null, and a queue of changes is not run beside the set queue of the same setting: both build
    the same sets, so their work is counted once for both, and what the changes take is told from the sets at checkpoints.
    """
    spark, out, top = rows.sparkSession, None, 0
    if n is not None:
        least, most, named_keys, keys, top = rows.agg(F.min("stream_key"), F.max("stream_key"), F.count("stream_key"), F.count("*"), F.max("seq")).first()
        top = top if least == most and named_keys == keys else 0
    names = [*METRICS, *(f"count_{i}" for i in range(len(METRICS), len(COUNTERS)))]
    schema = "stream_key string, place int, total boolean, window_end long, " + ", ".join(f"{c} long" for c in names)
    jvm = spark.sparkContext._jvm
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), TASKS_A_CORE * spark.sparkContext.defaultParallelism)
    encoder = jvm.org.apache.spark.sql.Encoders.row(jvm.org.apache.spark.sql.types.StructType.fromDDL(schema))
    for size in sorted({s.size for s in settings}):
        places = [i for i, s in enumerate(settings) if s.size == size]
        spread = sliced(rows, RowWindow(max(settings[i].w for i in places)), size)
        lanes = len(places) if n is not None and n < FEW_SLICES * size else 1
        if lanes > 1 and top:
            slices = -(-top // size)
            apart = spread.where(f"slice < {slices}").select("slice", "own", "seq", "score", "prob").repartitionById(slices, F.col("slice").cast("int"))
            # One shuffle, which each setting reads in tasks of its own; the stream's name is put back afterwards.
            sorts = apart.sortWithinPartitions("seq").withColumn("stream_key", F.lit(None).cast("string"))
            pieces = [sorts.withColumn("lane", F.lit(i)) for i in range(lanes)]
        else:
            spread = spread.withColumn("lane", F.explode(F.sequence(F.lit(0), F.lit(lanes - 1))) if lanes > 1 else F.lit(0))
            pieces = [spread.repartition(parts, "stream_key", "slice", "lane").sortWithinPartitions("slice", "lane", "stream_key", "seq")]
        run = measure(spark, texts([settings[i] for i in places], timed or lanes > 1), size, step, lanes, not timed and lanes == 1)
        passed = [DataFrame(p.select("stream_key", "slice", "lane", "own", "seq", "score", "prob")._jdf.mapPartitions(run, encoder), spark) for p in pieces]
        found = reduce(DataFrame.unionByName, passed)
        if lanes > 1 and top:
            found = found.withColumn("stream_key", F.lit(least))
        found = found.withColumn("setting", F.element_at(F.array(*map(F.lit, places)), F.col("place") + 1))
        out = found if out is None else out.unionByName(found)
    return out.select("stream_key", "setting", "total", "window_end", *[F.when(~F.col("total"), F.col(c)).alias(c) for c in METRICS], *[F.when(F.col("total") & F.lit(timed or c != "nanos"), F.col(n)).alias(c) for n, c in zip(names, COUNTERS, strict=True)])


def spaces(rows: DataFrame, settings: list[Setting], step: int) -> DataFrame:
    """setting, method, k, w, tau, window_end, METRICS at every step-th full window; sets is an int."""
    found = measured(rows, settings, step, timed=False).where("not total").withColumn("sets", F.col("sets").cast("int"))
    return found.join(F.broadcast(named(rows.sparkSession, settings)), "setting").select("setting", "method", "k", "w", "tau", "window_end", *METRICS)


def works(rows: DataFrame, settings: list[Setting], step: int = 1 << 40, n: int | None = None, timed: bool = False) -> DataFrame:
    """A line for each setting: setting, method, k, w, tau, COUNTERS summed over slices (nanos null, if not timed), and mean_bytes and max_bytes at every step-th full window."""
    sums = measured(rows, settings, step, n, timed).groupBy("setting").agg(*[F.sum(c).alias(c) for c in COUNTERS], F.avg("space_bytes").alias("mean_bytes"), F.max("space_bytes").alias("max_bytes"))
    return named(rows.sparkSession, settings).join(sums, "setting", "left")
