"""Helpers that the pipeline operators share: shared storage, checked broadcasts, samples, text hashing."""

from __future__ import annotations

import sys
import tempfile
import uuid
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of (id, ...) that may be broadcast, some tens of MB; beyond it joins shuffle.
BROADCAST_ROWS = 1_000_000
#: Bytes of text and rows that a worker looks at together.
PIECE_BYTES, PIECE_ROWS = 2_000_000, 1_000
#: Words whose shingles are hashed together.
STRETCH_WORDS = 1 << 16


@cache
def local_folder() -> str:
    """A folder of this machine, for sessions without a shared one: tests in local mode."""
    return f"file://{tempfile.mkdtemp(prefix='worldtop-shared-')}"


class Workspace:
    """Parquet tables in the folder that the cluster shares (``spark.checkpoint.dir``); they cut lineage."""

    def __init__(self, spark: SparkSession, name: str):
        root = spark.conf.get("spark.checkpoint.dir", None)
        if not root:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir must name a folder that the cluster shares")
            root = local_folder()
        self.spark, self.root = spark, f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Write df once and read it back."""
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        """Delete tables that no later step reads."""
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
            path.getFileSystem(conf).delete(path, True)


def bounded(batches: Iterator[pa.RecordBatch], column: str) -> Iterator[pa.RecordBatch]:
    """The batches in pieces of at most PIECE_ROWS rows and PIECE_BYTES of a text column, or one row."""
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch[column]), 0).to_numpy(zero_copy_only=False)
        upto = np.concatenate(([0], np.cumsum(sizes, dtype=np.int64)))
        at = 0
        while at < batch.num_rows:
            end = int(np.searchsorted(upto, upto[at] + PIECE_BYTES, side="right")) - 1
            end = min(max(end, at + 1), at + PIECE_ROWS, batch.num_rows)
            yield batch.slice(at, end - at)
            at = end
    pa.default_memory_pool().release_unused()


def free_name(df: DataFrame, name: str) -> str:
    """The name, with underscores added until no column of df has it."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def maybe_broadcast(df: DataFrame, rows: int, limit: int = BROADCAST_ROWS) -> DataFrame:
    """Broadcast df if its counted rows are within the bound; otherwise the join shuffles."""
    return F.broadcast(df) if rows <= limit else df


def crc_mod(column: str, modulus: int) -> Column:
    """crc32 of the id written as text, modulo modulus; null for a null id."""
    return F.pmod(F.crc32(F.col(column).cast("string").cast("binary")), F.lit(modulus))


def bounded_ids(rows: DataFrame, by: str, per_value: int) -> DataFrame:
    """At most per_value ids for each value of by: the smallest hash of each of per_value hash buckets.

    Two long columns in, hash aggregation with map-side combine; the result has at most
    per_value rows for each value, whatever the input's size.
    """
    hashed = rows.select(F.col(by).alias("by"), "doc_id", F.xxhash64(F.lit("sample"), "doc_id").alias("h"))
    buckets = hashed.groupBy("by", F.pmod("h", F.lit(per_value)).alias("bucket")).agg(F.min("h").alias("h"))
    return hashed.join(F.broadcast(buckets.select("by", "h")), ["by", "h"]).select("doc_id", F.col("by").alias(by))


def worker_cache() -> dict:
    """A dict that lives as long as the Python worker."""
    return sys.__dict__.setdefault("_worldtop_cache", {})


def mix64(x: np.ndarray) -> np.ndarray:
    """Finalising mix of 64-bit values, in place."""
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def rolling_tables(n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Random value of each byte, and powers of an odd base and of its inverse modulo 2**64, at least n + 1 of each."""
    cache = worker_cache()
    if "rolling" not in cache or len(cache["rolling"][1]) <= n:
        size = max(1 << 16, 1 << int(n + 1).bit_length())
        base = 0x9E3779B97F4A7C15 | 1
        inverse = pow(base, -1, 1 << 64)
        values = np.random.default_rng(20240607).integers(1, 1 << 63, 256, dtype=np.uint64)
        powers = []
        for b in (base, inverse):
            steps = np.full(size, b, np.uint64)
            steps[0] = 1
            powers.append(np.multiply.accumulate(steps))
        cache["rolling"] = (values, *powers)
    return cache["rolling"]


def prefix_hashes(data: np.ndarray) -> np.ndarray:
    """Prefix sums of byte values times powers; see span_hashes."""
    values, powers, _ = rolling_tables(len(data))
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(values[data] * powers[: len(data)], out=out[1:])
    return out


def span_hashes(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of the byte strings [start, end) of the text that prefix was made of."""
    _, _, inverse = rolling_tables(len(prefix) - 1)
    return mix64((prefix[end] - prefix[start]) * inverse[start] + (end - start).astype(np.uint64))


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's shingles of width words.

    Words are runs of bytes other than space and \\t..\\r after lower-casing A-Z; a text of
    fewer words is one shingle; null or wordless texts have none.
    """
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    data = np.frombuffer(b" ".join(words), np.uint8)
    gaps = np.flatnonzero(data == 32)
    starts = np.concatenate(([0], gaps + 1))
    ends = np.concatenate((gaps, [len(data)]))
    if len(starts) < width:
        starts, ends = starts[:1], ends[-1:]
    else:
        starts, ends = starts[: len(starts) - width + 1], ends[width - 1 :]
    parts = []
    for at in range(0, len(starts), STRETCH_WORDS):
        first, last = starts[at : at + STRETCH_WORDS], ends[at : at + STRETCH_WORDS]
        parts.append(span_hashes(prefix_hashes(data[first[0] : last[-1]]), first - first[0], last - first[0]))
    return np.unique(np.concatenate(parts))
