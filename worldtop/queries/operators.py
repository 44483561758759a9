"""Queries of the operators around the methods: scans, joins, aggregates, windows, sets, streams, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from worldtop.functions.table_functions import recency_prob, register, topk_udaf
from worldtop.model import RowWindow, TimeWindow
from worldtop.operators.joins import asof, band
from worldtop.operators.sliding import sliding_topk, state_metrics
from worldtop.operators.static import topk, with_payload
from worldtop.queries import oracle as sql
from worldtop.queries.methods import HOUR, K, SEMANTICS, STEP, TAU, WINDOW, Query, rounded
from worldtop.semantics import MostProbableK, ThresholdK, semantics
from worldtop.sources import tables
from worldtop.sources.shared import shared_folder
from worldtop.sources.streams import replay
from worldtop.streaming.panes import hopping_topk
from worldtop.streaming.processor import run_once, timed_stream, topk_stream, use_rocksdb

QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
MEMBER = MostProbableK(K)
ANSWERS_SQL = sql.answer(sql.rowed("events", WINDOW, STEP), "member", K)
THRESHOLD_SQL = sql.answer(sql.rowed("events", WINDOW, STEP), "threshold", K, TAU)


def query(oracle: str | None = None):
    """Register a query under its function's name."""

    def put(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return put


def answers(spark: SparkSession, d: str, sem=MEMBER) -> DataFrame:
    return rounded(sliding_topk(tables.events(spark, d), sem, RowWindow(WINDOW), "buffered_segments", STEP), sem)


@query("select count(*) as n, count(distinct event_type) as types, round(sum(value), 2) as total from events")
def op_scan_parquet(spark: SparkSession, d: str) -> DataFrame:
    return tables.table(spark, d, "events").agg(F.count("*").alias("n"), F.countDistinct("event_type").alias("types"), F.round(F.sum("value"), 2).alias("total"))


@query(f"select event_type, count(*) as n, round(avg({sql.EVENT_PROB}), 6) as mean_prob from events group by event_type")
def op_class_map_broadcast_join(spark: SparkSession, d: str) -> DataFrame:
    rows = tables.with_class(tables.table(spark, d, "events"), tables.EVENT_CLASSES, "event_type")
    return rows.groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.avg("class_prob"), 6).alias("mean_prob"))


@query(f"select position, seq, a.score, prob_topk, lang, source, length(text) as chars from ({sql.static('documents', 'member', K)}) a join documents on doc_id = seq")
def op_payload_join(spark: SparkSession, d: str) -> DataFrame:
    found = rounded(topk(tables.documents(spark, d), MEMBER), MEMBER).drop("stream_key")
    texts = tables.table(spark, d, "documents").select(F.col("doc_id").alias("seq"), "lang", "source", F.length("text").alias("chars"))
    return with_payload(found, texts).select("position", "seq", "score", "prob_topk", "lang", "source", "chars")


@query(f"select event_type, count(*) as n from events where event_id + 1 in (select seq from ({ANSWERS_SQL})) group by event_type")
def op_semi_ever_top(spark: SparkSession, d: str) -> DataFrame:
    ever = answers(spark, d).select((F.col("seq") - 1).alias("event_id"))
    return tables.table(spark, d, "events").join(ever, "event_id", "left_semi").groupBy("event_type").agg(F.count("*").alias("n"))


@query(f"select event_type, count(*) as n from events where event_id + 1 not in (select seq from ({ANSWERS_SQL})) group by event_type")
def op_anti_never_top(spark: SparkSession, d: str) -> DataFrame:
    ever = answers(spark, d).select((F.col("seq") - 1).alias("event_id"))
    return tables.table(spark, d, "events").join(ever, "event_id", "left_anti").groupBy("event_type").agg(F.count("*").alias("n"))


@query(f"select window_end, count(*) as n, round(max(score), 6) as best, round(sum(prob), 6) as expected from ({sql.rowed('events', WINDOW, WINDOW)}) group by window_end")
def op_band_join(spark: SparkSession, d: str) -> DataFrame:
    """Window ends met with the rows they cover."""
    rows = tables.events(spark, d)
    ends = rows.where(F.col("seq") % WINDOW == 0).select(F.col("seq").alias("window_end"))
    return band(rows, "seq", ends, "window_end", WINDOW).groupBy("window_end").agg(F.count("*").alias("n"), F.round(F.max("score"), 6).alias("best"), F.round(F.sum("prob"), 6).alias("expected"))


@query(f"""select event_type, count(*) as n, count(best) as known, sum(best) as total from (
    select event_type, (select max(window_end) from (select distinct window_end from ({ANSWERS_SQL})) a where a.window_end <= e.event_id + 1) as best from events e) group by event_type""")
def op_asof_answer(spark: SparkSession, d: str) -> DataFrame:
    """The latest answer at or before each reading."""
    ends = answers(spark, d).select(F.col("window_end").alias("at")).distinct()
    readings = tables.table(spark, d, "events").select((F.col("event_id") + 1).alias("at"), "event_type")
    seen = asof(readings, ends, "at", 4096).withColumnRenamed("latest", "best")
    return seen.groupBy("event_type").agg(F.count("*").alias("n"), F.count("best").alias("known"), F.sum("best").alias("total"))


@query(f"""with m as ({sql.stored('events_uniform', 60, 3, 1000, 'set_queue')}) select method, count(*) as checkpoints, round(avg(space_bytes), 3) as mean_bytes, max(space_bytes) as max_bytes from m group by method""")
def op_agg_metrics(spark: SparkSession, d: str) -> DataFrame:
    m = state_metrics(tables.events_uniform(spark, d), MostProbableK(3), RowWindow(60), "set_queue", 1000)
    return m.groupBy("method").agg(F.count("*").alias("checkpoints"), F.round(F.avg("space_bytes"), 3).alias("mean_bytes"), F.max("space_bytes").alias("max_bytes"))


@query(f"select position, count(distinct seq) as winners from ({ANSWERS_SQL}) group by position")
def op_distinct_winners(spark: SparkSession, d: str) -> DataFrame:
    return answers(spark, d).groupBy("position").agg(F.countDistinct("seq").alias("winners"))


PLACES = "nation join region on n_regionkey = r_regionkey join customer on c_nationkey = n_nationkey"


def places(spark: SparkSession, d: str) -> DataFrame:
    nation, region, customer = (tables.table(spark, d, t) for t in ("nation", "region", "customer"))
    return customer.join(F.broadcast(nation.join(F.broadcast(region), nation.n_regionkey == region.r_regionkey)), customer.c_nationkey == nation.n_nationkey)


@query(f"select r_name, c_mktsegment, count(*) as n, round(sum(c_acctbal), 2) as total from {PLACES} group by cube (r_name, c_mktsegment)")
def op_cube_metrics(spark: SparkSession, d: str) -> DataFrame:
    return places(spark, d).cube("r_name", "c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("c_acctbal"), 2).alias("total"))


@query(f"select r_name, n_name, count(*) as n, round(sum(c_acctbal), 2) as total from {PLACES} group by rollup (r_name, n_name)")
def op_rollup_metrics(spark: SparkSession, d: str) -> DataFrame:
    return places(spark, d).rollup("r_name", "n_name").agg(F.count("*").alias("n"), F.round(F.sum("c_acctbal"), 2).alias("total"))


@query(f"select r_name, c_mktsegment, count(*) as n from {PLACES} group by grouping sets ((r_name), (c_mktsegment), ())")
def op_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    frame = places(spark, d).select("r_name", "c_mktsegment")
    return spark.sql("select r_name, c_mktsegment, count(*) as n from {frame} group by grouping sets ((r_name), (c_mktsegment), ())", frame=frame)


@query(f"""with m as (select * from ({sql.stored('events_uniform', 60, 3, 1000, 'set_queue')}) union all select * from ({sql.stored('events_uniform', 60, 3, 1000, 'delta_queue')}))
    select window_end, max(case when method = 'set_queue' then rows_stored end) as set_queue, max(case when method = 'delta_queue' then rows_stored end) as delta_queue from m group by window_end""")
def op_pivot_methods(spark: SparkSession, d: str) -> DataFrame:
    rows = tables.events_uniform(spark, d)
    both = [state_metrics(rows, MostProbableK(3), RowWindow(60), m, 1000) for m in ("set_queue", "delta_queue")]
    return both[0].unionByName(both[1]).groupBy("window_end").pivot("method", ["set_queue", "delta_queue"]).agg(F.max("rows_stored"))


@query("""select event_type, count(*) as n, sum(place) as places, sum(tied) as tied, sum(dense) as dense, sum(quarter) as quarters from (
    select event_type, row_number() over w as place, rank() over v as tied, dense_rank() over v as dense, ntile(4) over w as quarter from events
    window w as (partition by event_type order by value desc, event_id), v as (partition by event_type order by value desc)) group by event_type""")
def op_rank_functions(spark: SparkSession, d: str) -> DataFrame:
    by = W.partitionBy("event_type")
    full, ties = by.orderBy(F.desc("value"), "event_id"), by.orderBy(F.desc("value"))
    ranked = tables.table(spark, d, "events").select("event_type", F.row_number().over(full).alias("place"), F.rank().over(ties).alias("tied"), F.dense_rank().over(ties).alias("dense"), F.ntile(4).over(full).alias("quarter"))
    return ranked.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("place").alias("places"), F.sum("tied").alias("tied"), F.sum("dense").alias("dense"), F.sum("quarter").alias("quarters"))


@query("""select event_type, count(*) as n, sum(case when value > before then 1 else 0 end) as rises, sum(case when value < after then 1 else 0 end) as before_rises from (
    select event_type, value, lag(value) over w as before, lead(value) over w as after from events window w as (partition by event_type order by event_id)) group by event_type""")
def op_lag_changes(spark: SparkSession, d: str) -> DataFrame:
    w = W.partitionBy("event_type").orderBy("event_id")
    rows = tables.table(spark, d, "events").select("event_type", "value", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"))
    return rows.groupBy("event_type").agg(F.count("*").alias("n"), F.count_if(F.col("value") > F.col("before")).alias("rises"), F.count_if(F.col("value") < F.col("after")).alias("before_rises"))


@query("select event_id, max(value) over (partition by event_type order by event_id rows between 9 preceding and current row) as best from events")
def op_rows_frame(spark: SparkSession, d: str) -> DataFrame:
    return tables.table(spark, d, "events").select("event_id", F.max("value").over(W.partitionBy("event_type").orderBy("event_id").rowsBetween(-9, 0)).alias("best"))


@query("select event_id, count(*) over (partition by event_type order by ts range between interval 6 hour preceding and current row) as n from events")
def op_range_frame(spark: SparkSession, d: str) -> DataFrame:
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    return tables.table(spark, d, "events").select("event_id", F.count("*").over(W.partitionBy("event_type").orderBy(micros).rangeBetween(-6 * HOUR, 0)).alias("n"))


@query("select event_id, value from events order by value desc, event_id limit 25")
def op_topn(spark: SparkSession, d: str) -> DataFrame:
    return tables.table(spark, d, "events").select("event_id", "value").orderBy(F.desc("value"), "event_id").limit(25)


@query(f"select seq, count(*) as n from (select seq from ({ANSWERS_SQL}) union all select seq from ({THRESHOLD_SQL})) group by seq")
def op_union_answers(spark: SparkSession, d: str) -> DataFrame:
    both = answers(spark, d).select("seq").unionByName(answers(spark, d, ThresholdK(K, TAU)).select("seq"))
    return both.groupBy("seq").agg(F.count("*").alias("n"))


@query(f"select window_end, seq from ({ANSWERS_SQL}) intersect select window_end, seq from ({THRESHOLD_SQL})")
def op_intersect_semantics(spark: SparkSession, d: str) -> DataFrame:
    return answers(spark, d).select("window_end", "seq").intersect(answers(spark, d, ThresholdK(K, TAU)).select("window_end", "seq"))


@query(f"select window_end, seq from ({THRESHOLD_SQL}) except select window_end, seq from ({ANSWERS_SQL})")
def op_except_semantics(spark: SparkSession, d: str) -> DataFrame:
    return answers(spark, d, ThresholdK(K, TAU)).select("window_end", "seq").subtract(answers(spark, d).select("window_end", "seq"))


@query(sql.static("events_json", "member", K, best=300))
def op_json_prob(spark: SparkSession, d: str) -> DataFrame:
    """Probabilities out of the JSON column."""
    k = F.from_json("props", "k long")["k"]
    rows = tables.UncertainSpec("event_id + 1", "value", (k + 1) / F.lit(101.0)).apply(tables.table(spark, d, "events"))
    return rounded(topk(rows, MEMBER), MEMBER)


@query("select date_trunc('day', ts) as day, count(*) as n, round(max(value), 6) as best from events group by 1")
def op_date_trunc(spark: SparkSession, d: str) -> DataFrame:
    day = F.date_trunc("day", F.col("ts").cast("timestamp")).cast("timestamp_ntz").alias("day")
    return tables.table(spark, d, "events").groupBy(day).agg(F.count("*").alias("n"), F.round(F.max("value"), 6).alias("best"))


@query("select lower(o_orderstatus) || '-' || regexp_extract(o_orderpriority, '^[0-9]') as stream_key, count(*) as n, max(length(o_orderpriority)) as longest from orders group by 1")
def op_string_keys(spark: SparkSession, d: str) -> DataFrame:
    key = F.concat_ws("-", F.lower("o_orderstatus"), F.regexp_extract("o_orderpriority", "^[0-9]", 0)).alias("stream_key")
    return tables.table(spark, d, "orders").groupBy(key).agg(F.count("*").alias("n"), F.max(F.length("o_orderpriority")).alias("longest"))


@query(f"""with lists as (select window_end, list(seq) as seqs from ({ANSWERS_SQL}) group by window_end),
    pairs as (select *, lag(seqs) over (order by window_end) as before from lists)
    select window_end, len(list_filter(seqs, lambda x: not list_contains(before, x))) as entered, len(list_filter(before, lambda x: not list_contains(seqs, x))) as "left" from pairs where before is not null""")
def op_array_delta(spark: SparkSession, d: str) -> DataFrame:
    """Rows that entered and left the answer between checkpoints."""
    lists = answers(spark, d).groupBy("stream_key", "window_end").agg(F.collect_list("seq").alias("seqs"))
    pairs = lists.withColumn("before", F.lag("seqs").over(W.partitionBy("stream_key").orderBy("window_end"))).where("before is not null")
    return pairs.select("window_end", F.size(F.array_except("seqs", "before")).alias("entered"), F.size(F.array_except("before", "seqs")).alias("left"))


@query(f"select o_orderpriority, count(*) as n, round(sum({sql.PRIORITY_PROB}), 4) as expected from orders group by o_orderpriority")
def op_map_lookup(spark: SparkSession, d: str) -> DataFrame:
    classes = F.create_map(*[F.lit(x) for pair in tables.PRIORITY_CLASSES.items() for x in pair])
    rows = tables.table(spark, d, "orders").withColumn("prob", F.element_at(classes, F.col("o_orderpriority")))
    return rows.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.round(F.sum("prob"), 4).alias("expected"))


@query(f"select time_bucket(interval 6 hour, ts, timestamp '2024-01-01') as pane, count(*) as n, round(max(value), 6) as best from events group by 1")
def op_tumbling(spark: SparkSession, d: str) -> DataFrame:
    panes = tables.table(spark, d, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "6 hours"))
    return panes.agg(F.count("*").alias("n"), F.round(F.max("value"), 6).alias("best")).select(F.col("window.start").cast("timestamp_ntz").alias("pane"), "n", "best")


HOPPING = f"select key, p.pane as window_end, seq, score, prob from ({sql.VIEWS['events']}) v join (select distinct epoch_us(ts) // {6 * HOUR} + h as pane from ({sql.VIEWS['events']}), (select unnest(range(0, 4)) as h) where epoch_us(ts) // {6 * HOUR} + h <= (select max(epoch_us(ts)) // {6 * HOUR} from ({sql.VIEWS['events']}))) p on epoch_us(ts) // {6 * HOUR} > p.pane - 4 and epoch_us(ts) // {6 * HOUR} <= p.pane"


@query(sql.answer(HOPPING, "member", K))
def op_hopping_panes(spark: SparkSession, d: str) -> DataFrame:
    """The last 24 hours every 6 hours, from merged compact sets of 6-hour panes."""
    return rounded(hopping_topk(tables.events(spark, d), MEMBER, 6 * HOUR, 4), MEMBER)


@query("""with gaps as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 24 hour then 0 else 1 end as opens from events),
    sessions as (select user_id, ts, sum(opens) over (partition by user_id order by ts rows unbounded preceding) as session from gaps)
    select user_id, session_size, count(*) as sessions from (select user_id, session, count(*) as session_size from sessions group by all) group by all""")
def op_session(spark: SparkSession, d: str) -> DataFrame:
    sized = tables.table(spark, d, "events").groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "24 hours")).agg(F.count("*").alias("session_size"))
    return sized.groupBy("user_id", "session_size").agg(F.count("*").alias("sessions"))


@query("""select a.event_type, count(*) as pairs from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour where a.event_type = 'click' and b.event_type = 'purchase' group by a.event_type""")
def op_interval_join(spark: SparkSession, d: str) -> DataFrame:
    rows = tables.table(spark, d, "events").select("user_id", "ts", "event_type")
    a = rows.where("event_type = 'click'").select("user_id", F.col("ts").alias("clicked"), "event_type")
    b = rows.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("bought"))
    return a.join(b, "user_id").where("bought > clicked and bought <= clicked + interval 1 hour").groupBy("event_type").agg(F.count("*").alias("pairs"))


@query("select event_type, approx_count_distinct(user_id) > 0 as any_users, quantile_disc(value, 0.5) as median from events group by event_type")
def op_percentile(spark: SparkSession, d: str) -> DataFrame:
    return tables.table(spark, d, "events").groupBy("event_type").agg((F.approx_count_distinct("user_id") > 0).alias("any_users"), F.expr("percentile_disc(0.5) within group (order by value)").alias("median"))


def replayed(spark: SparkSession, d: str, folder: str, files: int) -> DataFrame:
    """Events as files of a stream."""
    use_rocksdb(spark)
    tables.table(spark, d, "events").repartitionByRange(4, "event_id").write.parquet(f"{folder}/in")
    raw = replay(spark, f"{folder}/in", tables.SCHEMAS["events"], files)
    return tables.UncertainSpec("event_id + 1", "value", F.element_at(F.create_map(*[F.lit(x) for p in tables.EVENT_CLASSES.items() for x in p]), F.col("event_type")), F.col("ts").cast("timestamp")).apply(raw)


def stream(sem, spark: SparkSession, d: str, files: int) -> DataFrame:
    """What a stream of events answered."""
    folder = shared_folder(spark)
    return rounded(run_once(topk_stream(replayed(spark, d, folder, files), sem, RowWindow(WINDOW), step=STEP), folder), sem)


for _s in SEMANTICS:
    QUERIES[f"stream_{_s}"] = lambda spark, d, sem=semantics(_s, K, TAU): stream(sem, spark, d, 100)
    ORACLES[f"stream_{_s}"] = sql.answer(sql.rowed("events", WINDOW, STEP), _s, K, TAU)


@query(f"select * from ({sql.answer(sql.timed('events', 3, 1), 'member', K)}) where window_end < (select epoch_us(max(ts)) // {HOUR} * {HOUR} from events)")
def stream_timed_member(spark: SparkSession, d: str) -> DataFrame:
    """Hourly answers of the last three hours, by event-time timers; those before the last full hour, as that may wait for more rows."""
    folder = shared_folder(spark)
    found = run_once(timed_stream(replayed(spark, d, folder, 100), MEMBER, TimeWindow(3 * HOUR), HOUR, "0 seconds"), folder)
    last = tables.table(spark, d, "events").agg((F.floor(F.unix_micros(F.max("ts").cast("timestamp")) / HOUR) * HOUR).alias("last"))
    return rounded(found.join(F.broadcast(last)).where("window_end < last").drop("last"), MEMBER)  # last is one line


@query(f"select key as stream_key, position as place, seq, score, chance from (select a.stream_key as key, position, seq, score, prob_topk as chance from ({sql.answer(f'select key, 0 as window_end, seq, score, prob from (select *, max(seq) over (partition by key) as top from ({sql.VIEWS['events_by_type']})) where seq > top - 100', 'member', K)}) a)")
def udtf_topk(spark: SparkSession, d: str) -> DataFrame:
    """The table function over SQL: each stream's last 100 rows."""
    register(spark)
    rows = tables.events_by_type(spark, d).select("stream_key", "seq", "score", "prob")
    rows.createOrReplaceTempView("worldtop_events_by_type")
    out = spark.sql("select * from uncertain_topk(table(worldtop_events_by_type) partition by stream_key order by (seq), 5, 'member', 100)")
    return out.withColumn("chance", F.round("chance", 6))


@query(f"select stream_key, seq as member from ({sql.static('events_by_type', 'member', K)})")
def udaf_topk(spark: SparkSession, d: str) -> DataFrame:
    return topk_udaf(tables.events_by_type(spark, d), K).select("stream_key", F.explode("seqs").alias("member"))


@query("""select event_type, count(*) as n, round(avg(greatest(pow(0.5, epoch_us(top - ts) / 3600000000.0 / 48), 0.001)), 4) as mean_prob from (select *, max(ts) over () as top from events) group by event_type""")
def udf_prob(spark: SparkSession, d: str) -> DataFrame:
    rows = tables.table(spark, d, "events").withColumn("micros", F.unix_micros(F.col("ts").cast("timestamp")))
    top = rows.agg(F.max("micros").alias("top"))
    aged = rows.join(F.broadcast(top)).withColumn("prob", recency_prob((F.col("top") - F.col("micros")) / F.lit(3.6e9)))
    return aged.groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.avg("prob"), 4).alias("mean_prob"))


