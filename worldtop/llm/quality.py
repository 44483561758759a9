"""Quality classifier: a linear hinge-loss model over n-gram indicators scaled by class log-count ratios.

Indicators: byte bigrams of the whole text, and runs of one to three word shapes (case, last sign, length
class, same word as before).  Their log-count ratios come from all labelled learning rows; the linear model
is fitted by dual coordinate descent on a bounded, balanced sample of them (SAMPLE_PER_CLASS).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldtop.llm.shared import Workspace, bounded_ids, crc_mod, maybe_broadcast, prefix_hashes, span_hashes

#: Most labelled rows of each class in the sample that the linear model is fitted on.
SAMPLE_PER_CLASS = 1500
BIGRAMS, SHAPES = 1 << 16, 1 << 16
FEATURES = BIGRAMS + SHAPES


def char_classes() -> np.ndarray:
    """Class of each byte: 0 lower case, 1 upper case, 2 digit, 3 beyond ASCII, else 4 + (sign modulo 28)."""
    table = np.array([4 + b % 28 for b in range(256)], np.int64)
    table[97:123], table[65:91], table[48:58], table[128:] = 0, 1, 2, 3
    return table


def indicators(text: str | None) -> np.ndarray:
    """Sorted ids of the n-grams that occur in a text; none for null or empty."""
    raw = np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)
    if not len(raw):
        return np.empty(0, np.int64)
    wide = raw.astype(np.int64)
    seen = np.zeros(BIGRAMS, bool)
    seen[wide[:-1] * 256 + wide[1:]] = True
    found = [np.flatnonzero(seen)]
    inner = np.concatenate(([False], (raw != 32) & ((raw < 9) | (raw > 13)), [False]))
    edges = np.flatnonzero(inner[1:] != inner[:-1])
    starts, ends = edges[::2], edges[1::2]
    if len(starts):
        classes = char_classes()[raw]
        same = np.zeros(len(starts), np.int64)
        words = span_hashes(prefix_hashes(raw), starts, ends)
        same[1:] = words[1:] == words[:-1]
        length = np.minimum(np.log2(ends - starts).astype(np.int64), 4)
        second = np.minimum(classes[np.minimum(starts + 1, ends - 1)], 4)
        before_last = np.minimum(classes[np.maximum(ends - 2, starts)], 5)
        shape = (((np.minimum(classes[starts], 5) * 5 + second) * 6 + before_last) * 32 + classes[ends - 1]) * 10 + length * 2 + same
        seen = np.zeros(SHAPES, bool)
        gram = np.zeros(len(shape), np.uint64)
        for n in (1, 2, 3):
            if len(shape) >= n:
                gram = gram[: len(shape) - n + 1] * np.uint64(1_000_003) + shape[n - 1 :].astype(np.uint64) + np.uint64(n)
                seen[((gram * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype(np.int64)] = True
        found.append(BIGRAMS + np.flatnonzero(seen))
    return np.concatenate(found)


def scaled(features: np.ndarray, ratios: np.ndarray) -> np.ndarray:
    """Ratios of the features present, as a unit vector."""
    x = ratios[features]
    return x / (np.sqrt(x @ x) or 1.0)


def fit_hinge(rows: list[np.ndarray], signs: np.ndarray, ratios: np.ndarray, cost: float = 1.0, epochs: int = 12, seed: int = 7) -> tuple[np.ndarray, float]:
    """Weights and bias of an L2-regularised hinge-loss model, by dual coordinate descent."""
    weights, bias = np.zeros(len(ratios)), 0.0
    xs = [scaled(f, ratios) for f in rows]
    norms = np.array([x @ x + 1.0 for x in xs])
    alpha = np.zeros(len(rows))
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            slope = signs[i] * (weights[rows[i]] @ xs[i] + bias) - 1
            new = min(max(alpha[i] - slope / norms[i], 0.0), cost)
            if new != alpha[i]:
                step = (new - alpha[i]) * signs[i]
                weights[rows[i]] += step * xs[i]
                bias += step
                alpha[i] = new
    return weights, bias


def class_counts(labelled: DataFrame) -> DataFrame:
    """Of (text, label 0/1): in how many rows of either label each n-gram occurs; feature -1 counts rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros((2, FEATURES + 1), np.int64)
        for batch in batches:
            for text, label in zip(batch["text"], batch["label"].to_pylist(), strict=True):
                counts[label, indicators(text.as_py())] += 1
                counts[label, FEATURES] += 1
        at = np.flatnonzero(counts.any(axis=0))
        yield pa.RecordBatch.from_arrays([pa.array(np.where(at == FEATURES, -1, at)), pa.array(counts[0, at]), pa.array(counts[1, at])], names=["feature", "zeros", "ones"])

    parts = labelled.select("text", "label").mapInArrow(run, "feature long, zeros long, ones long")
    return parts.groupBy("feature").agg(F.sum("zeros").alias("zeros"), F.sum("ones").alias("ones"))


def learn(documents: DataFrame, labels: DataFrame, sample_per_class: int = SAMPLE_PER_CLASS) -> tuple[np.ndarray, float, np.ndarray]:
    """Linear weights, bias and log-count ratios."""
    spark = documents.sparkSession
    work = Workspace(spark, "quality")
    known = (
        labels.where("quality in (0, 1) and doc_id is not null").where(crc_mod("doc_id", 3) != 1).groupBy("doc_id").agg(F.max("quality").cast("int").alias("label"))
    )
    known = work.keep(known, "labels")
    n = known.count()
    texts = documents.select("doc_id", "text")
    counts = class_counts(texts.join(maybe_broadcast(known, n), "doc_id")).toPandas()  # at most FEATURES + 1 rows
    totals = counts[counts.feature == -1]
    zeros, ones = np.zeros(FEATURES), np.zeros(FEATURES)
    grams = counts[counts.feature >= 0]
    zeros[grams.feature], ones[grams.feature] = grams.zeros, grams.ones
    n0, n1 = (int(totals[c].sum()) for c in ("zeros", "ones"))
    ratios = np.log((ones + 1) / (n1 + 2)) - np.log((zeros + 1) / (n0 + 2))
    sample = bounded_ids(known, "label", sample_per_class)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [indicators(t.as_py()).astype(np.int32).tobytes() for t in batch["text"]]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["label"], pa.array(rows, pa.binary())], names=["doc_id", "label", "features"])

    once = texts.join(F.broadcast(sample), "doc_id").groupBy("doc_id", "label").agg(F.max("text").alias("text"))  # an id that repeats counts once
    chosen = once.mapInArrow(run, "doc_id long, label int, features binary").toPandas().sort_values(["doc_id", "features"])
    if not n0 or not n1:
        return np.zeros(FEATURES), 1.0 if n1 else -1.0 if n0 else 0.0, ratios
    rows = [np.frombuffer(f, np.int32).astype(np.int64) for f in chosen.features]
    weights, bias = fit_hinge(rows, np.where(chosen.label == 1, 1.0, -1.0), ratios)
    work.drop("labels")
    return weights, bias, ratios


def keep_good(documents: DataFrame, labels: DataFrame, sample_per_class: int = SAMPLE_PER_CLASS) -> DataFrame:
    """The rows of documents that classify gives label 1, with all their columns; see there for nulls and ties."""
    weights, bias, ratios = learn(documents, labels, sample_per_class)
    model = documents.sparkSession.sparkContext.broadcast((weights, bias, ratios))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, b, r = model.value
        for batch in batches:
            found = (indicators(text.as_py()) for text in batch["text"])
            yield batch.filter(pa.array([bool(w[f] @ scaled(f, r) + b >= 0) for f in found], pa.bool_()))

    return documents.mapInArrow(run, documents.schema)


def classify(documents: DataFrame, labels: DataFrame, sample_per_class: int = SAMPLE_PER_CLASS) -> DataFrame:
    """doc_id, held_out, score (0 to 1, higher: label 1 likelier), predicted of every row.

    Learns from labels of rows whose crc32(doc_id) mod 3 is not 1 (repeated labels of a document: the higher);
    null labels and ids teach nothing.  Null and empty texts have no n-gram: their score is the bias's.  With
    labels of one class only, every row gets that class; with none, 0.5.  Repeated rows are scored alike;
    other columns are not read; an empty table gives an empty result.  held_out of a null id is null.
    """
    weights, bias, ratios = learn(documents, labels, sample_per_class)
    model = documents.sparkSession.sparkContext.broadcast((weights, bias, ratios))  # 2 MB, whatever the input

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, b, r = model.value
        for batch in batches:
            margin = np.full(batch.num_rows, b)
            for i, text in enumerate(batch["text"]):
                features = indicators(text.as_py())
                margin[i] += w[features] @ scaled(features, r)
            score = 1 / (1 + np.exp(-2 * np.clip(margin, -300, 300)))
            yield pa.RecordBatch.from_arrays(
                [batch["doc_id"], batch["held_out"], pa.array(score), pa.array((score >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"]
            )

    rows = documents.select("doc_id", (crc_mod("doc_id", 3) == 1).alias("held_out"), "text")
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")
