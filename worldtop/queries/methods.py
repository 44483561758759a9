"""Queries of the methods: static answers, sliding windows, state sizes, experiments."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from worldtop.functions.profile import prefixes_expr, room
from worldtop.model import RowWindow, TimeWindow, Unbounded
from worldtop.operators.measured import Setting, spaces, works
from worldtop.operators.sliding import changes, sliding_topk, state_metrics, timed_topk
from worldtop.operators.static import ANSWERS, compact_sizes, prefix_topk, topk
from worldtop.operators.worlds import member_chances
from worldtop.queries import oracle as sql
from worldtop.semantics import MostProbableK, Semantics, ThresholdK, semantics
from worldtop.sources import tables
from worldtop.sources.shared import kept

Query = Callable[[SparkSession, str], DataFrame]
SEMANTICS = ("member", "threshold", "rank_winner", "vector")
METHODS = ("recompute", "full_window", "set_queue", "delta_queue", "segment_queue", "buffered_segments")
K, TAU = 5, 0.3
WINDOW, STEP = 200, 50
HOUR = 3_600_000_000

QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def rounded(answers: DataFrame, sem: Semantics) -> DataFrame:
    chance = ANSWERS[sem.name][1]
    return answers.withColumn(chance, F.round(chance, 6))


def add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def static_queries() -> None:
    for s in SEMANTICS:
        sem = semantics(s, K, TAU)
        add(f"topk_{s}", lambda spark, d, sem=sem: rounded(topk(tables.events(spark, d), sem), sem), sql.static("events", s, K, TAU))
        add(f"topk_prefix_{s}", lambda spark, d, sem=sem: rounded(prefix_topk(tables.events(spark, d), sem), sem), sql.static("events", s, K, TAU))
        add(f"keyed_topk_{s}", lambda spark, d, sem=sem: rounded(topk(tables.events_by_type(spark, d), sem), sem), sql.static("events_by_type", s, K, TAU))
        add(f"keyed_topk_orders_{s}", lambda spark, d, sem=sem: rounded(topk(tables.orders(spark, d), sem), sem), sql.static("orders", s, K, TAU))
        add(f"topk_documents_{s}", lambda spark, d, sem=sem: rounded(topk(tables.documents(spark, d), sem), sem), sql.static("documents", s, K, TAU))
    add("profile_prefix", profile_prefix, f"{sql.walk(sql.whole('events'), K)} select i, seq, score, round(inc, 6) as prob_topk, round(room, 6) as room from scored")
    add("worlds_small", lambda spark, d: member_chances(tables.events(spark, d).orderBy(F.desc("score"), "seq").limit(10), 3).withColumn("prob_topk", F.round("prob_topk", 6)), sql.worlds("events", 10, 3))


def profile_prefix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Inclusion chances of the 200 best readings, by array functions alone."""
    best = tables.events(spark, sf_dir).orderBy(F.desc("score"), "seq").limit(200)
    one = best.agg(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("minus"), "seq", "prob"))).alias("rows"))
    before = one.select("rows", prefixes_expr(F.transform("rows", lambda r: r["prob"]), K).alias("cnt"))
    lines = before.select(F.posexplode(F.arrays_zip("rows", "cnt")).alias("i", "x"))
    return lines.select(
        (F.col("i") + 1).cast("long").alias("i"), F.col("x.rows.seq").alias("seq"), (-F.col("x.rows.minus")).alias("score"),
        F.round(F.col("x.rows.prob") * room(F.col("x.cnt")), 6).alias("prob_topk"), F.round(room(F.col("x.cnt")), 6).alias("room"),
    )


def sliding_queries() -> None:
    for s in SEMANTICS:
        sem = semantics(s, K, TAU)
        oracle = sql.answer(sql.rowed("events", WINDOW, STEP), s, K, TAU)
        keyed = sql.answer(sql.rowed("events_by_type", 100, STEP), s, K, TAU)
        by_day = sql.answer(sql.timed("events", 24, 24), s, K, TAU)
        for m in METHODS:
            add(f"sw_{s}_{m}", lambda spark, d, sem=sem, m=m: rounded(sliding_topk(tables.events(spark, d), sem, RowWindow(WINDOW), m, STEP), sem), oracle)
        add(f"sw_{s}_auto", lambda spark, d, sem=sem: rounded(sliding_topk(tables.events(spark, d), sem, RowWindow(WINDOW), "auto", STEP), sem), oracle)
        add(f"sw_{s}_insert_only", lambda spark, d, sem=sem: rounded(sliding_topk(tables.events(spark, d), sem, Unbounded(), "insert_only", 1000, emit_partial=True), sem), sql.answer(sql.upto("events", 1000), s, K, TAU) if s != "vector" else sql.answer(sql.upto("events", 1000), s, K))
        add(f"sw_keyed_{s}", lambda spark, d, sem=sem: rounded(sliding_topk(tables.events_by_type(spark, d), sem, RowWindow(100), "buffered_segments", STEP), sem), keyed)
        for m in ("full_window", "set_queue", "delta_queue", "segment_queue", "buffered_segments"):
            if s == "member":
                add(f"sw_time_gapped_{m}", lambda spark, d, sem=sem, m=m: rounded(timed_topk(tables.events_gapped(spark, d), sem, TimeWindow(3 * HOUR), HOUR, m), sem), sql.answer(sql.timed("events_gapped", 3, 1), s, K, TAU))
            add(f"sw_time_{s}_{m}", lambda spark, d, sem=sem, m=m: rounded(timed_topk(tables.events(spark, d), sem, TimeWindow(24 * HOUR), 24 * HOUR, m), sem), by_day)
    for s in SEMANTICS:
        sem = semantics(s, K, TAU)
        add(f"sw_time_hourly_{s}", lambda spark, d, sem=sem: rounded(timed_topk(tables.events(spark, d), sem, TimeWindow(3 * HOUR), HOUR), sem), sql.answer(sql.timed("events", 3, 1), s, K, TAU))
    add("sw_keyed_priority_member", lambda spark, d: rounded(sliding_topk(tables.orders(spark, d, "o_orderpriority", True), MostProbableK(K), RowWindow(WINDOW), "segment_queue", STEP), MostProbableK(K)), sql.answer(sql.rowed("orders_by_priority", WINDOW, STEP), "member", K))
    add("sw_changes_member", lambda spark, d: changes(sliding_topk(tables.events(spark, d), MostProbableK(3), RowWindow(50), "buffered_segments", 10)), f"""
        with answers as ({sql.answer(sql.rowed('events', 50, 10), 'member', 3)}),
        lists as (select stream_key, window_end, string_agg(seq, ',' order by position) as seqs from answers group by all)
        select stream_key, window_end, seqs from (select *, lag(seqs) over (partition by stream_key order by window_end) as before from lists) where before is distinct from seqs""")  # fmt: skip
    add("stress_sorted_member", stress_sorted, sql.answer(sql.rowed("events", WINDOW, STEP).replace(sql.VIEWS["events"], DESCENDING), "member", K))
    add("method_agreement", method_agreement, "select method, 0::bigint as mismatches from (values " + ", ".join(f"('{m}')" for m in METHODS[1:]) + ") t(method)")


DESCENDING = f"select 'all' as key, row_number() over (order by value desc, {sql.EVENT_PROB} desc, event_id) as seq, ts, value as score, {sql.EVENT_PROB} as prob from events"


def stress_sorted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Readings that arrive best first, which no synopsis can thin out."""
    rows = tables.resequenced(tables.events(spark, sf_dir), -F.col("score"), -F.col("prob"))
    sem = MostProbableK(K)
    return rounded(sliding_topk(rows, sem, RowWindow(WINDOW), "segment_queue", STEP), sem)


def method_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answer rows, at every position, in which a method differs from recomputation, for all four semantics."""
    out = None
    for m in METHODS[1:]:
        total = None
        for s in SEMANTICS:
            sem = semantics(s, 3, TAU)
            own, base = (rounded(sliding_topk(tables.events_uniform(spark, sf_dir), sem, RowWindow(50), x), sem) for x in (m, "recompute"))
            n = base.exceptAll(own).unionByName(own.exceptAll(base)).agg(F.count("*").alias("n"))
            total = n if total is None else total.unionByName(n)
        line = total.agg(F.sum("n").alias("mismatches")).select(F.lit(m).alias("method"), "mismatches")
        out = line if out is None else out.unionByName(line)
    return out


def state_queries() -> None:
    for m in ("full_window", "set_queue", "delta_queue", "segment_queue", "buffered_segments"):
        oracle = sql.stored("events_uniform", 60, 3, 1000, m) if m in ("full_window", "set_queue", "delta_queue") else None
        add(f"space_{m}", lambda spark, d, m=m: state_metrics(tables.events_uniform(spark, d), MostProbableK(3), RowWindow(60), m, 1000), oracle)
    add("compact_size", lambda spark, d: compact_sizes(tables.events(spark, d), (1, 2, 5, 10, 20)), sql.compact_sizes("events", [1, 2, 5, 10, 20]))
    add("exp_compact_size_synth", lambda spark, d: compact_sizes(tables.lineitem_synth(spark, d), (1, 2, 5, 10, 20, 50)), sql.compact_sizes("lineitem", [1, 2, 5, 10, 20, 50]))
    add("bounds_by_method", bounds_by_method)


#: Experiments: (stream, semantics) by the name their queries carry.
STREAMS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "synth": tables.lineitem_synth,
    "real": tables.events,
    "real_resampled": lambda spark, d: tables.events_resampled(spark, d, 2),
}
EXPERIMENT_METHODS = ("full_window", "set_queue", "delta_queue", "segment_queue", "buffered_segments")
KS, WS = (2, 5, 10), (100, 300, 1000)


def experiment(stream: str, s: str, vary: str, measure: str) -> Query:
    """Mean and largest space at checkpoints, or work for each row, of all methods as k or W grows."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = STREAMS[stream](spark, sf_dir)
        sizes = [(k, 300) for k in KS] if vary == "k" else [(5, w) for w in WS]
        settings = [Setting(m, semantics(s, k, TAU), w, max(4 * w, 4000)) for k, w in sizes for m in EXPERIMENT_METHODS]
        if measure == "space":
            return spaces(rows, settings, 500).groupBy("method", "k", "w").agg(
                F.round(F.avg("space_bytes"), 1).alias("mean_bytes"), F.max("space_bytes").alias("max_bytes"), F.round(F.avg("rows_stored"), 1).alias("mean_rows"), F.max("sets").alias("max_sets"))
        return works(rows, settings).select(
            "method", "k", "w", "rows", F.round(F.col("cells_computed") / F.col("rows"), 3).alias("cells_per_row"), F.round(F.col("builds") / F.col("rows"), 4).alias("builds_per_row"),
            F.round(F.col("touched") / F.col("rows"), 4).alias("touched_per_row"), "merges", "flushes", "rebuilds", "doublings")

    return run


def published(stream: Callable[[SparkSession, str], DataFrame], vary: str) -> Query:
    """Space, ratio to the whole window's, and work and microseconds a row at the published setting.

    With n rows, k is 20 for windows of n/1000 to n/10 and 5 to 50 for windows of n/10: at sf0.1, 1,000,000 rows and windows of up
    to 100,000.  Unbuffered segments run where windows are small, and the queues of sets, which take milliseconds a row, not at all.
    """

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = kept(stream(spark, sf_dir))
        n = rows.count()
        sizes = [(k, n // 10) for k in (5, 10, 20, 50)] if vary == "k" else [(20, n // part) for part in (1000, 100, 20, 10)]
        settings = [Setting(m, MostProbableK(k), w, max(4 * w, 4000)) for k, w in sizes for m in ["full_window", "buffered_segments"] + ["segment_queue"] * (w <= 100)]
        return works(rows, settings, max(100, n // 100), n, timed=True).select(
            "method", "k", "w", F.round("mean_bytes", 1).alias("mean_bytes"), "max_bytes", F.round((6.0 * F.col("w")) / F.col("mean_bytes"), 2).alias("times_smaller"),
            F.round(F.col("cells_computed") / F.col("rows"), 3).alias("cells_per_row"), F.round(F.col("nanos") / F.col("rows") / 1000, 2).alias("us_per_row"))

    return run


def thresholds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Space of all methods for members over thresholds of 0.1, 0.3 and 0.5."""
    settings = [Setting(m, ThresholdK(K, tau), 300, 4000) for tau in (0.1, 0.3, 0.5) for m in EXPERIMENT_METHODS]
    lines = spaces(tables.events(spark, sf_dir), settings, 500).groupBy("method", "k", "w", "tau")
    found = lines.agg(F.round(F.avg("space_bytes"), 1).alias("mean_bytes"), F.max("space_bytes").alias("max_bytes"), F.max("sets").alias("max_sets"))
    return found.select("method", "k", "w", "mean_bytes", "max_bytes", "max_sets", "tau")


def space_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many times the whole window's space that of each other method is, at the same checkpoints, as W grows."""
    rows, out = tables.events_uniform(spark, sf_dir), None
    for w in (50, 200):
        for m in EXPERIMENT_METHODS[1:]:
            base, own = (state_metrics(rows, MostProbableK(3), RowWindow(w), x, 500, 4000) for x in ("full_window", m))
            both = own.join(base.select("window_end", F.col("space_bytes").alias("base")), "window_end")
            line = both.groupBy("method", "w").agg(F.round(F.avg(F.col("base") / F.col("space_bytes")), 4).alias("times_smaller"))
            out = line if out is None else out.unionByName(line)
    return out


def experiment_queries() -> None:
    add("exp_thresholds", thresholds)
    add("exp_space_ratio", space_ratio)
    for vary in ("k", "w"):
        add(f"exp_published_{vary}_synth", published(tables.scaled, vary))
        add(f"exp_published_{vary}_real", published(tables.events_resampled, vary))
    for measure in ("space", "cost"):
        for vary in ("k", "w"):
            for stream in STREAMS:
                add(f"exp_{measure}_{vary}_{stream}", experiment(stream, "member", vary, measure))
            for s in SEMANTICS[1:]:
                add(f"exp_{measure}_{vary}_real_{s}", experiment("real", s, vary, measure))


def bounds_by_method(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measured space at checkpoints over the growth that theory gives, for each method."""
    from worldtop.plans.choose import bound

    rows = tables.events_uniform(spark, sf_dir)
    out = None
    for m in EXPERIMENT_METHODS:
        metrics = state_metrics(rows, MostProbableK(5), RowWindow(300), m, 500, 4000).groupBy("method").agg(F.avg("rows_stored").alias("mean_rows"))
        line = metrics.select("method", F.round("mean_rows", 2).alias("mean_rows"), F.round(F.col("mean_rows") / F.lit(float(bound(m, 300, 5, 12)[0])), 4).alias("over_bound"))
        out = line if out is None else out.unionByName(line)
    return out


def example_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The four newest readings: few enough for their answers to be worked out by hand."""
    return tables.events(spark, sf_dir).orderBy(F.desc("seq")).limit(4)


def example_queries() -> None:
    newest = f"select key, 0 as window_end, seq, score, prob from ({sql.VIEWS['events']}) order by seq desc limit 4"
    for s in SEMANTICS:
        sem = semantics(s, 2, TAU)
        add(f"ex_four_readings_{s}", lambda spark, d, sem=sem: rounded(topk(example_rows(spark, d), sem), sem), f"select * exclude (window_end) from ({sql.answer(newest, s, 2, TAU)})")


for register in (static_queries, sliding_queries, state_queries, experiment_queries, example_queries):
    register()
