"""The JVM's kernels against the Python ones, and the one pass that experiments make."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

from tests.conftest import SF
from worldtop.model import RowWindow
from worldtop.operators import measured as passes
from worldtop.operators.measured import Setting, measured, spaces, works
from worldtop.operators.sliding import COUNTERS, METRICS
from worldtop.queries import methods
from worldtop.semantics import MostProbableK, semantics
from worldtop.sources import tables
from worldtop.synopsis import synopsis

WORK = [c for c in COUNTERS if c != "nanos"]


def streams(spark):
    """Readings of many kinds: certain, hopeless, tied and falling ones, and two keys of which one is null."""
    few = tables.events_by_type(spark, SF).where("stream_key = 'click' and seq <= 170")
    uneven = "case when seq % 50 = 0 then 1.0 when seq between 120 and 260 then 0.02 + (seq * 37 % 11) / 400 else (1 + seq * 7919 % 97) / 100 end"
    made = spark.range(1, 601).selectExpr("id as seq").selectExpr("cast(null as string) as stream_key", "seq", "cast(null as timestamp) as ts", "if(seq > 450, cast(-seq as double), cast(seq * 131 % 71 as double)) as score", f"cast({uneven} as double) as prob")
    return few.unionByName(made)


def in_python(rows, s, step):
    """Metrics at checkpoints and summed counters of the Python kernel, slice by slice, for rows of one stream."""
    seen, done = [], Counter()
    for piece in range((len(rows) - 1) // s.size + 1):
        state = synopsis(s.method, RowWindow(s.w), s.sem)
        for seq, score, prob in rows[max(0, piece * s.size - s.w + 1) : (piece + 1) * s.size]:
            state.offer((-score, seq, prob, 0))
            if seq > piece * s.size and seq % step == 0 and seq >= s.w:
                seen.append((seq, *(state.metrics()[m] for m in METRICS)))
        done.update(state.counts)
    return seen, [done[c] for c in WORK]


@pytest.mark.parametrize("name", methods.SEMANTICS)
def test_kernels_store_and_do_what_the_python_ones_do(spark, name):
    rows = streams(spark).localCheckpoint()
    settings = [Setting(m, semantics(name, k, tau), w, size) for k, tau, w, size in ((1, 0.3, 25, 60), (3, 0.1, 60, 60), (4, 1.0, 9, 200), (2, 0.3, 100, None)) for m in methods.EXPERIMENT_METHODS]
    found = measured(rows, settings, 7, 600 if name == "member" else None).collect()  # few slices: tasks of their own
    for key in (None, "click"):
        own = [tuple(r)[1:] for r in rows.where(F.col("stream_key").eqNullSafe(key)).select("stream_key", "seq", "score", "prob").orderBy("seq").collect()]
        for i, s in enumerate(settings):
            got = [r for r in found if r["setting"] == i and r["stream_key"] == key]
            total = [r for r in got if r["total"]]
            seen = sorted((r["window_end"], *(r[m] for m in METRICS)) for r in got if not r["total"])
            assert (seen, [sum(r[c] for r in total) for c in WORK]) == in_python(own, s, 7), (s, key)
            assert all(r["nanos"] > 0 for r in total)


def test_settings_without_rows_have_lines(spark):
    none = streams(spark).where("seq < 0")
    settings = [Setting(m, MostProbableK(2), 5) for m in methods.EXPERIMENT_METHODS]
    assert [r["rows"] for r in works(none, settings).collect()] == [None] * len(settings)
    assert spaces(none, settings, 5).count() == 0


def experiments(*of):
    return [n for n in methods.QUERIES if n.startswith(of)]


def plan(df):
    return df._jdf.queryExecution().toString()


@pytest.mark.parametrize("name", experiments("exp_cost_k_real", "exp_cost_w_real", "exp_space_k_real", "exp_space_w_real", "exp_thresholds"))
def test_experiments_read_their_stream_once(spark, name):
    """All methods and sizes go through the rows side by side, in the JVM; each once cost a pass of its own in Python."""
    got = plan(methods.QUERIES[name](spark, SF)).split("== Physical Plan ==")[1]
    assert got.count("MapPartitions ") == 1 and "MapInArrow" not in got


def test_few_slices_of_one_stream_are_tasks_of_their_own(spark):
    """By hash, some of the six once met in one task, and rows were sorted by their stream's name first."""
    rows = streams(spark).where("stream_key is null").withColumn("stream_key", F.lit("all")).localCheckpoint()
    settings = [Setting(m, MostProbableK(3), 50, 200) for m in ("full_window", "buffered_segments")]
    found = measured(rows, settings, 7, 600)
    assert "Sort [seq#" in plan(found).split("== Physical Plan ==")[1]
    tasks = found.where("total").select("setting", "window_end", F.spark_partition_id().alias("task")).collect()
    assert len(tasks) == len({r["task"] for r in tasks}) == 6
    lines = [Counter(tuple(r) for r in measured(rows, settings, 7, n).drop("nanos").collect()) for n in (600, None)]
    assert lines[0] == lines[1]


@pytest.mark.parametrize("name", ["exp_published_k_real", "exp_published_k_synth"])
def test_settings_in_tasks_of_their_own_share_a_shuffle(spark, name):
    """Each row was once shuffled anew for each of the eight settings."""
    df = methods.QUERIES[name](spark, SF)
    assert len(df.collect()) == 8
    final = plan(df).split("== Initial Plan ==")[0].split("== Physical Plan ==")[1]
    assert final.count("MapPartitions ") == 8 and final.count("ReusedExchange") == 7


def test_queues_of_one_answer_build_what_they_hold_alike_once(spark, monkeypatch):
    """Long and short windows, sets and segments: each once built its sets anew, 20 and more for a row, though all of them held the same ones."""
    rows = streams(spark).localCheckpoint()
    settings = [Setting(m, semantics("member", 3, 0.3), w, 200) for w in (25, 50, 100) for m in ("set_queue", "segment_queue", "delta_queue", "buffered_segments")]
    kernels, shares = passes.measure, []

    def seen(*given):
        shares.append(given[5])
        return kernels(*given)

    monkeypatch.setattr(passes, "measure", seen)
    shared, alone = (Counter(tuple(r) for r in measured(rows, settings, 7, timed=timed).drop("nanos").collect()) for timed in (False, True))
    assert shares == [True, False] and shared == alone and len(shared) > 100


def test_line_items_are_numbered_without_python(spark, monkeypatch):
    """Each was once handed to Python, with all its columns, for its number."""
    monkeypatch.delattr("pyspark.sql.classic.dataframe.DataFrame.mapInArrow")
    rows = tables.lineitem_synth(spark, SF).select("seq", "score").collect()
    n = tables.table(spark, SF, "lineitem").count()
    assert sorted(r["seq"] for r in rows) == sorted(int(r["score"]) for r in rows) == list(range(1, n + 1))


#: Queries that count without timing.
COUNTING = ["exp_cost_k_real_rank_winner", "exp_cost_k_real_threshold", "exp_cost_k_real_vector", "exp_space_w_real_threshold", "exp_thresholds", "exp_space_k_real", "exp_cost_w_real_threshold", "exp_cost_w_real_rank_winner"]


@pytest.mark.parametrize("name", COUNTING)
def test_queues_that_build_the_same_sets_build_them_once(spark, monkeypatch, name):
    """A queue of changes once built all its sets anew beside the set queue, which took half the time; few large tasks kept cores waiting."""
    texts, given = passes.texts, []

    def seen(settings, alone):
        given.append(texts(settings, alone))
        return given[-1]

    monkeypatch.setattr(passes, "texts", seen)
    df = methods.QUERIES[name](spark, SF)
    assert "REPARTITION_BY_NUM" in plan(df)
    shared = df.collect()
    assert len(shared) == 15 and [t.split(",")[0] for g in given for t in g.split(";") if t.count(",") == 5] == ["delta_queue"] * 3
    monkeypatch.setattr(passes, "texts", lambda settings, alone: texts(settings, True))
    assert Counter(map(tuple, shared)) == Counter(map(tuple, methods.QUERIES[name](spark, SF).collect()))


@pytest.mark.parametrize("name", methods.SEMANTICS)
def test_shared_queues_count_as_those_that_run_alone(spark, name):
    rows = streams(spark).localCheckpoint()
    settings = [Setting(m, semantics(name, k, tau), w, size) for k, tau, w, size in ((1, 0.3, 25, 60), (3, 0.1, 60, 60), (4, 1.0, 9, 200)) for m in ("delta_queue", "set_queue")]
    shared, alone = (Counter(tuple(r) for r in measured(rows, settings, 7, timed=timed).drop("nanos").collect()) for timed in (False, True))
    assert shared == alone and len(shared) > 100


def test_long_windows_with_ties_are_kept_in_rank_order(spark):
    """Windows of several chunks, with few distinct scores, that fill up, stay and run empty from below."""
    rows = spark.range(1, 6001).selectExpr("'all' as stream_key", "id as seq", "cast(null as timestamp) as ts", "cast(if(id > 4000, -id, id * 131 % 7) as double) as score", "(1 + id * 7919 % 97) / 100D as prob").localCheckpoint()
    s = Setting("full_window", MostProbableK(3), 2500, 6000)
    found = measured(rows, [s], 250).collect()
    total = [r for r in found if r["total"]]
    seen = sorted((r["window_end"], *(r[m] for m in METRICS)) for r in found if not r["total"])
    own = [tuple(r) for r in rows.select("seq", "score", "prob").orderBy("seq").collect()]
    assert (seen, [sum(r[c] for r in total) for c in WORK]) == in_python(own, s, 250)
