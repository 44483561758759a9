"""Uncertain views of the given tables, and the portable pseudo-random columns they use."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from worldtop.model import UncertainSpec
from worldtop.sources.streams import dense_seq

PRIME = 2147483647
# Confidence classes and their probabilities.
EVENT_CLASSES = {"purchase": 0.8, "signup": 0.7, "click": 0.6, "view": 0.5, "error": 0.4}
PRIORITY_CLASSES = {"1-URGENT": 0.8, "2-HIGH": 0.7, "3-MEDIUM": 0.6, "4-NOT SPECIFIED": 0.5, "5-LOW": 0.4}
SIGHTING_CLASSES = {"R/V": 0.8, "VIS": 0.7, "RAD": 0.6, "SAT-LOW": 0.5, "SAT-MED": 0.4, "SAT-HIGH": 0.3, "EST": 0.4}

#: Classes that a map may hold; it is broadcast.
MOST_CLASSES = 10_000

SCHEMAS = {
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "labels": "doc_id long, quality int, toxic int",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table, with its explicit schema where one is known."""
    reader = spark.read.schema(SCHEMAS[name]) if name in SCHEMAS else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def hashed(number: Column) -> Column:
    """Pseudo-random long under PRIME of a long column."""
    a = (number.cast("long") * 48271 + 11) % PRIME
    return (a * a) % PRIME


def uniform_prob(number: Column) -> Column:
    """Pseudo-random probability on a grid of 0.001, never 0 or 1."""
    return ((hashed(number) % 999) + 1) / F.lit(1000.0)


def permutation_key(number: Column) -> Column:
    return ((((hashed(number) + 12345) * 69621) % PRIME) * 3 + 1) % PRIME


def class_map(spark: SparkSession, classes: dict[str, float], column: str) -> DataFrame:
    """A small table of classes and probabilities, to be broadcast."""
    return spark.createDataFrame(list(classes.items()), f"{column} string, class_prob double")


def read_classes(spark: SparkSession, path: str, column: str, kind: str = "csv") -> dict[str, float]:
    """A class map from a CSV file (with a header) or lines of JSON: column and class_prob; a class that repeats or has no valid probability fails."""
    reader = spark.read.schema(f"{column} string, class_prob double")
    rows = (reader.option("header", True).csv(path) if kind == "csv" else reader.json(path)).limit(MOST_CLASSES + 1).collect()
    if len(rows) > MOST_CLASSES or len({r[0] for r in rows}) < len(rows) or not all(r[0] is not None and r[1] is not None and 0 < r[1] <= 1 for r in rows):
        raise ValueError("a class map needs distinct classes with probabilities over 0 and at most 1")
    return {r[0]: r[1] for r in rows}


def with_class(df: DataFrame, classes: dict[str, float], column: str) -> DataFrame:
    return df.join(F.broadcast(class_map(df.sparkSession, classes, column)), column)



def events(spark: SparkSession, sf_dir: str, key: str = "'all'") -> DataFrame:
    """Readings in order of event_id, with probabilities by class."""
    rows = with_class(table(spark, sf_dir, "events"), EVENT_CLASSES, "event_type")
    return UncertainSpec("event_id + 1", "value", "class_prob", F.col("ts").cast("timestamp"), key).apply(rows)


def events_uniform(spark: SparkSession, sf_dir: str, key: str = "'all'") -> DataFrame:
    """The same readings with pseudo-random probabilities."""
    return UncertainSpec("event_id + 1", "value", uniform_prob(F.col("event_id")), F.col("ts").cast("timestamp"), key).apply(table(spark, sf_dir, "events"))


def events_resampled(spark: SparkSession, sf_dir: str, times: int = 10) -> DataFrame:
    """A stream of so many readings as events has, times over, each a pseudo-random draw, with replacement, from events."""
    source = with_class(table(spark, sf_dir, "events"), EVENT_CLASSES, "event_type").select("event_id", "value", "class_prob")
    size = source.agg(F.max("event_id") + 1).first()[0] or 1
    draws = spark.range(1, times * size + 1).select(F.col("id").alias("draw"), (hashed(F.col("id")) % size).alias("event_id"))
    return UncertainSpec("draw", "value", "class_prob").apply(draws.join(source, "event_id"))


def events_gapped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Readings with long silences: 60 of each 240."""
    return events(spark, sf_dir).where("floor((seq - 1) / 60) % 4 = 0")


def scaled(spark: SparkSession, sf_dir: str, times: int = 10) -> DataFrame:
    """A generated stream of so many rows as events has, times over: pseudo-random ranks and probabilities."""
    n = times * table(spark, sf_dir, "events").count()
    return UncertainSpec("id", permutation_key(F.col("id")), uniform_prob(F.col("id"))).apply(spark.range(1, n + 1))


def lineitem_synth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A random permutation of scores with pseudo-random probabilities, one row for each line item."""
    columns = [c.split()[0] for c in SCHEMAS["lineitem"].split(", ")]
    numbered = dense_seq(table(spark, sf_dir, "lineitem"), columns, keep=[])
    ranked = dense_seq(numbered.select("seq", permutation_key(F.col("seq")).alias("place")), ["place", "seq"], name="rank_no", keep=["seq"])
    total = ranked.agg(F.max("rank_no")).first()[0] or 0
    return UncertainSpec("seq", F.lit(total + 1) - F.col("rank_no"), uniform_prob(F.col("seq"))).apply(ranked)


def orders(spark: SparkSession, sf_dir: str, key: str = "o_orderstatus", uniform: bool = False) -> DataFrame:
    """Orders by date within each key, with probabilities by priority, or pseudo-random ones."""
    rows = table(spark, sf_dir, "orders").withColumn("stream_key", F.expr(key))
    rows = dense_seq(rows, ["o_orderdate", "o_orderkey"], by="stream_key")
    prob = uniform_prob(F.col("o_orderkey")) if uniform else F.col("class_prob")
    rows = rows if uniform else with_class(rows, PRIORITY_CLASSES, "o_orderpriority")
    return UncertainSpec("seq", "o_totalprice", prob, F.col("o_orderdate").cast("timestamp"), "stream_key").apply(rows)


def events_by_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Readings of each type as a stream of its own, with pseudo-random probabilities."""
    rows = dense_seq(table(spark, sf_dir, "events"), ["event_id"], by="event_type")
    return UncertainSpec("seq", "value", uniform_prob(F.col("event_id")), F.col("ts").cast("timestamp"), "event_type").apply(rows)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents by length, with probabilities by their labels; the text stays behind."""
    rows = table(spark, sf_dir, "documents").select("doc_id", "n_chars").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    prob = "case when quality = 1 then if(toxic = 1, 0.5, 0.8) when quality = 0 then if(toxic = 1, 0.3, 0.4) else 0.6 end"
    return UncertainSpec("doc_id", "n_chars", prob).apply(rows)


def resequenced(rows: DataFrame, *order: Column) -> DataFrame:
    """The same readings arriving in another order, by ascending values."""
    places = [f"place_{i}_" for i in range(len(order))]
    keyed = rows.withColumns(dict(zip(places, order, strict=True))).withColumnRenamed("seq", "seq_")
    return dense_seq(keyed, [*places, "seq_"], by="stream_key").select(rows.columns)
