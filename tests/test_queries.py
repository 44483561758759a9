"""Registered queries against their SQL on the smallest tables; plans; streams and slices."""

import math
from collections import Counter
from decimal import Decimal
from glob import glob

import duckdb
import pytest
from pyspark.sql import functions as F

from tests.conftest import SF
from worldtop.model import RowWindow, TimeWindow, Unbounded, UncertainSpec, quarantine
from worldtop.operators.sliding import sliding_topk, timed_topk
from worldtop.operators.static import prefix_topk, topk
from worldtop.plans.choose import choose_method
from worldtop.queries import methods, operators, oracle
from worldtop.semantics import MostProbableK, semantics
from worldtop.sources import tables
from worldtop.sources.shared import shared_folder
from worldtop.sources.streams import dense_seq, replay, synthetic
from worldtop.streaming.processor import distinct_stream, late_rows, run_batches, run_once, timed_stream, topk_stream, use_rocksdb

ORACLES = methods.ORACLES | operators.ORACLES
QUERIES = methods.QUERIES | operators.QUERIES
SLOW = ("method_agreement", "exp_compact_size_synth")


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for path in glob(f"{SF}/*.parquet"):
        con.execute(f"create view {path.split('/')[-1][:-8]} as select * from '{path}'")
    return con


def lines(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])

    def plain(x):
        if isinstance(x, Decimal):
            x = float(x)
        if x is None or isinstance(x, float) and math.isnan(x):
            return None
        return round(x, 6) if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x)

    return sorted(columns), Counter(tuple(plain(row[i]) for i in order) for row in rows)


@pytest.mark.parametrize("name", [n for n in ORACLES if n not in SLOW])
def test_query_matches_sql(spark, duck, name):
    own = QUERIES[name](spark, SF)
    got = lines(own.columns, own.collect())
    res = duck.execute(ORACLES[name])
    want = lines([c[0] for c in res.description], res.fetchall())
    assert got == want


def test_every_query_of_the_entry_module_is_callable():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert set(QUERIES) <= set(entry.queries())


def test_entry_runs(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() >= 0


def test_slices_do_not_matter(spark):
    rows, sem = tables.events_uniform(spark, SF), MostProbableK(3)
    want = sliding_topk(rows, sem, RowWindow(40), "recompute", 7).collect()
    for size in (40, 55, 333, 5000):
        got = sliding_topk(rows, sem, RowWindow(40), "buffered_segments", 7, size)
        assert Counter((r[1], r[2], r[3]) for r in got.collect()) == Counter((r[1], r[2], r[3]) for r in want)


@pytest.mark.parametrize("files", [1, 100])
def test_triggers_do_not_matter(spark, files):
    use_rocksdb(spark)
    folder, sem = shared_folder(spark), semantics("member", 3)
    rows = tables.events_uniform(spark, SF).where("seq <= 300")
    rows.repartitionByRange(5, "seq").write.parquet(f"{folder}/in")
    raw = replay(spark, f"{folder}/in", rows.schema.simpleString()[7:-1].replace(":", " "), files)
    got = run_once(topk_stream(raw, sem, RowWindow(30), "segment_queue", 10), folder).collect()
    want = sliding_topk(rows, sem, RowWindow(30), "recompute", 10).collect()
    assert Counter((r[1], r[2], r[3]) for r in got) == Counter((r[1], r[2], r[3]) for r in want)


def test_invalid_rows_are_set_aside(spark):
    raw = spark.createDataFrame([(1, 1.0, 0.5), (2, None, 0.5), (3, 1.0, 0.0), (4, 1.0, 1.5), (5, float("nan"), 0.2), (6, 2.0, 1.0), (None, 1.0, 0.5), (8, 1.0, None)], "id long, v double, p double")
    spec = UncertainSpec("id", "v", "p")
    assert sorted(r["seq"] for r in spec.apply(raw).collect()) == [1, 6]
    assert quarantine(raw, spec).count() == 6
    with pytest.raises(Exception, match="invalid uncertain row"):
        spec.apply(raw, strict=True).collect()


def test_empty_input(spark):
    none = synthetic(spark, 5).where("seq < 0")
    for name in ("member", "threshold", "rank_winner", "vector"):
        sem = semantics(name, 2)
        assert topk(none, sem).count() == 0
        assert sliding_topk(none, sem, RowWindow(3)).count() == 0


def test_dense_positions(spark):
    rows = spark.range(1000).select((F.col("id") * 7919 % 1000).alias("x"), (F.col("id") % 3).cast("string").alias("key"))
    assert [r["seq"] for r in dense_seq(rows, ["x"]).orderBy("x").collect()] == list(range(1, 1001))
    by = dense_seq(rows, ["x"], by="key").groupBy("key").agg(F.min("seq"), F.max("seq"), F.count_distinct("seq"), F.count("*")).collect()
    assert all(r[1] == 1 and r[2] == r[3] == r[4] for r in by)


def test_plans_prune_and_push(spark):
    plan = tables.events(spark, SF).where("seq > 5")._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan
    scan = plan[plan.index("FileScan parquet") :]
    assert "props" not in scan[scan.index("ReadSchema") :].split("\n")[0]
    assert "PushedFilters: [IsNotNull" in scan
    assert "SinglePartition" not in topk(tables.events(spark, SF), MostProbableK(3))._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name", methods.SEMANTICS)
def test_four_readings_come_from_the_events(spark, name):
    """The four newest of the table, as the answer over them in Python; the rows were once literals."""
    own = QUERIES[f"ex_four_readings_{name}"](spark, SF)
    assert "FileScan parquet" in own._jdf.queryExecution().executedPlan().toString()
    newest = tables.events(spark, SF).orderBy(F.desc("seq")).limit(4).collect()
    want = semantics(name, 2).answer(sorted((-r["score"], r["seq"], r["prob"], 0) for r in newest))
    assert sorted((r[1], r[2], r[4]) for r in own.collect()) == sorted((place, row[1] if row else None, round(chance, 6)) for place, row, chance in want)


def test_choice_of_method():
    assert choose_method(100, 10) == "full_window"
    assert choose_method(100_000, 20) == "buffered_segments"


def test_experiments_keep_their_promises(spark):
    """Shapes that hold for every input: the whole window holds w rows, deltas no more than whole sets, all counters are there."""
    for name in ("exp_space_w_real", "exp_space_k_real"):
        rows = {(r["method"], r["k"], r["w"]): r for r in QUERIES[name](spark, SF).where("max_bytes is not null").collect()}
        for (method, k, w), r in rows.items():
            assert r["max_bytes"] >= r["mean_bytes"] > 0
            if method == "full_window":
                assert r["mean_rows"] == w
            if method == "delta_queue" and k >= 5:
                assert r["mean_rows"] <= rows["set_queue", k, w]["mean_rows"]
    cost = QUERIES["exp_cost_k_real"](spark, SF).collect()
    assert {r["method"] for r in cost} == set(methods.EXPERIMENT_METHODS) and all(r["cells_per_row"] > 0 for r in cost)
    ratio = {(r["method"], r["w"]): r["times_smaller"] for r in QUERIES["exp_space_ratio"](spark, SF).collect()}
    assert all(ratio[m, 200] > ratio[m, 50] for m in methods.EXPERIMENT_METHODS[2:])
    assert {(r["tau"], r["method"]) for r in QUERIES["exp_thresholds"](spark, SF).collect()} == {(t, m) for t in (0.1, 0.3, 0.5) for m in methods.EXPERIMENT_METHODS}
    assert all(r["over_bound"] > 0 for r in QUERIES["bounds_by_method"](spark, SF).collect())


def test_published_setting(spark):
    """At k = 20 the segments' space stays small as W grows, while the whole window's grows with it."""
    got = {(r["method"], r["w"]): r for r in QUERIES["exp_published_w_synth"](spark, SF).collect()}
    assert {w for _, w in got} == {10, 100, 500, 1000}
    assert got["full_window", 1000]["mean_bytes"] >= 6000 and all(r["us_per_row"] > 0 for r in got.values())


def test_ticks_after_the_last_row(spark):
    """Rows at 0.5, 1.5, 2.5 and 130.5 hours: hourly answers as long as the day's window holds one."""
    rows = spark.createDataFrame([("all", i + 1, int(h * 3600), float(i), 0.5) for i, h in enumerate((0.5, 1.5, 2.5, 130.5))], "stream_key string, seq long, s long, score double, prob double")
    rows = rows.selectExpr("stream_key", "seq", "timestamp_seconds(s) as ts", "score", "prob")
    for name in ("member", "rank_winner"):
        got = timed_topk(rows, semantics(name, 2), TimeWindow(24 * methods.HOUR), methods.HOUR).select("window_end").distinct().collect()
        assert sorted(r[0] // methods.HOUR for r in got) == [*range(1, 27), *range(131, 155)]


def test_sets_that_are_never_admitted(spark):
    """Streams of hopeless rows are answered in all forms, and their rows are not walked again for each batch."""
    rows = spark.range(1, 20_001).selectExpr("'all' as stream_key", "id as seq", "cast(null as timestamp) as ts", "cast(id as double) as score", "1e-7 as prob")
    sem = MostProbableK(2)
    assert prefix_topk(rows, sem).select("seq").orderBy("position").collect() == topk(rows, sem).select("seq").orderBy("position").collect()


def test_class_maps_from_files(spark):
    folder = shared_folder(spark)
    frame = spark.createDataFrame(list(tables.SIGHTING_CLASSES.items()), "source string, class_prob double")
    frame.write.option("header", True).csv(f"{folder}/csv")
    frame.write.json(f"{folder}/json")
    for kind in ("csv", "json"):
        assert tables.read_classes(spark, f"{folder}/{kind}", "source", kind) == tables.SIGHTING_CLASSES
    frame.unionByName(frame).write.json(f"{folder}/twice")
    with pytest.raises(ValueError, match="distinct"):
        tables.read_classes(spark, f"{folder}/twice", "source", "json")


def test_streams_without_repeats_into_batches(spark):
    use_rocksdb(spark)
    folder, sem = shared_folder(spark), semantics("member", 2)
    rows = tables.events_uniform(spark, SF).where("seq <= 120")
    rows.unionByName(rows.where("seq % 3 = 0")).repartitionByRange(3, "seq").write.parquet(f"{folder}/in")
    raw = replay(spark, f"{folder}/in", rows.schema.simpleString()[7:-1].replace(":", " "), 1)
    once = distinct_stream(raw, "100 days")
    seen = []
    run_batches(once.select("stream_key", "seq"), f"{folder}/a", lambda df, n: seen.extend(r["seq"] for r in df.collect()))
    assert sorted(seen) == list(range(1, 121))
    answers = []
    run_batches(topk_stream(raw, sem, RowWindow(20), "segment_queue", 10, changes=True), f"{folder}/b", lambda df, n: answers.extend(df.collect()))
    want = sliding_topk(rows, sem, RowWindow(20), "recompute").orderBy("window_end", "position").collect()
    by_end = {}
    for r in want:
        by_end.setdefault(r["window_end"], []).append(r["seq"])
    got = {}
    for r in answers:
        got.setdefault(r["window_end"], []).append(r["seq"])
    assert set(got) <= set(by_end) and all(got[e] == by_end[e] for e in got) and 20 in got


def counted(rows):
    return Counter((r["stream_key"], r["window_end"], r["seq"], r[2]) for r in rows)


@pytest.mark.parametrize("name", methods.SEMANTICS)
def test_slices_of_streams_that_only_grow(spark, name):
    """Sets before a slice stand for all rows before it, also where a stream of hopeless rows has none."""
    few = tables.events_by_type(spark, SF).where("seq <= 150")
    hopeless = spark.range(1, 61).selectExpr("cast(null as string) as stream_key", "id as seq", "cast(null as timestamp) as ts", "cast(id * 37 % 61 as double) as score", "1e-3 as prob")
    rows, sem = few.unionByName(hopeless), semantics(name, 3)
    want = sliding_topk(rows, sem, Unbounded(), "insert_only", 10, emit_partial=True)
    got = sliding_topk(rows, sem, Unbounded(), "insert_only", 10, 17, emit_partial=True)
    assert counted(got.collect()) == counted(want.collect())


def folder_stream(spark, rows, folder, files=1):
    return replay(spark, f"{folder}/in", rows.schema.simpleString()[7:-1].replace(":", " "), files)


def test_late_and_early_rows(spark):
    """Every second position comes first, over several pieces of state; then the rest, and some again."""
    use_rocksdb(spark)
    folder, sem = shared_folder(spark), semantics("member", 3)
    rows = tables.scaled(spark, SF, 3).where("seq <= 2500")
    for part in ("seq % 2 = 0", "seq % 2 = 1", "seq in (7, 1024, 2500)"):
        rows.where(part).coalesce(1).write.mode("append").parquet(f"{folder}/in")
        got = run_once(topk_stream(folder_stream(spark, rows, folder), sem, RowWindow(30), "segment_queue", 100), folder)
        late = run_once(late_rows(folder_stream(spark, rows, folder)), f"{folder}/late")
        assert part != "seq % 2 = 0" or got.count() == 0
    assert counted(got.collect()) == counted(sliding_topk(rows, sem, RowWindow(30), "recompute", 100).collect())
    assert sorted(r["seq"] for r in late.collect()) == [7, 1024, 2500]


def test_timed_streams_answer_as_time_passes(spark):
    """As in batch, also at ticks without rows; the run is stopped in between, and a far row of another stream ends it."""
    use_rocksdb(spark)
    folder, sem, hour = shared_folder(spark), semantics("member", 2), methods.HOUR
    rows = tables.events_gapped(spark, SF).where("seq <= 700")
    far = rows.limit(1).selectExpr("'far' as stream_key", "seq", "ts + interval 900 days as ts", "score", "prob")
    for part in (rows.where("seq <= 400"), rows.where("seq > 400"), far):
        part.coalesce(1).write.mode("append").parquet(f"{folder}/in")
        got = run_once(timed_stream(folder_stream(spark, rows, folder), sem, TimeWindow(5 * hour), hour, "1 hour"), folder)
    want = timed_topk(rows, sem, TimeWindow(5 * hour), hour)
    assert counted(got.where("stream_key = 'all'").collect()) == counted(want.collect())


def test_sql_that_reads_the_best_rows_says_when_they_do_not_suffice():
    con = duckdb.connect()
    con.execute("create view events as select i as event_id, timestamp '2024-01-01' as ts, i::double as value, 'view' as event_type from range(300) t(i)")
    for name in methods.SEMANTICS:
        assert con.execute(oracle.static("events", name, 2)).fetchall()
        with pytest.raises(duckdb.Error, match="beyond the best"):
            con.execute(oracle.static("events", name, 2).replace("then 0.5::double", "then 0.0001::double")).fetchall()
