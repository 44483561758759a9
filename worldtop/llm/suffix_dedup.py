"""Exact substring dedup with a sparse suffix array, range-partitioned by sampled splitters.

Only suffixes that start at anchors are sorted.  The anchor of a LENGTH-byte window is the start of the GRAM
bytes in it with the least hash (the leftmost of equal ones), so equal windows have their anchors at the same
place, and every window belongs to one: nothing is sampled away.  The consecutive windows of one anchor are a
run; a window is named by how far it starts before its anchor, and the bytes of a run's windows are the anchor's
right side (its suffix) and its left side, which is read backwards.

1. Anchors whose GRAM bytes have a hash that occurs once are left out, as their windows are unique.  The others
   are cut out of the texts; those of a task that agree in both sides are repeated, and one of them goes on.
2. They are range-partitioned by splitters that Spark samples, by right side, left side and place, so that a
   hot suffix fills several buckets.  A bucket is sorted by multikey quicksort over 8-byte signs.  Neighbours
   with R bytes in common to the right and L to the left have the windows from LENGTH - R to L in common.  The
   last suffix of a bucket is compared with the first of the next one alike.
3. No other suffix has more in common to the right than a neighbour.  What a neighbour could not settle within
   that is open: the groups of open suffixes are sorted once more, by left side, which bounds the windows from
   the other end.  Open windows that are left after this are compared with those of their group as bytes.

Hashes only choose what is compared; every repeat is found as equal bytes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldtop.llm.shared import Workspace, bounded, free_name, maybe_broadcast, prefix_hashes, span_hashes

LENGTH, GRAM = 200, 40
#: Most bytes that an anchor's windows have to its left.
BEFORE = LENGTH - GRAM
#: Windows of a text that are looked at together; low bits of a hash hold the place within.
PLACE_BITS = 18
BUCKET_BYTES = 12_000_000
#: Bytes of distinct anchors that a task holds before it sends them on.
HELD_BYTES = 16_000_000
#: Hashes that may be broadcast, 8 bytes each, and occurrences of a hash from which it is joined apart.
BROADCAST_GRAMS, HOT = 2_000_000, 1_000
#: Places over which a group of open windows is spread where its head can't be broadcast.
SALTS = 16

#: Ranges of repeated windows (right is null), suffixes, and a bucket's outermost suffixes (part is not null) with what they share with their neighbour inside.
LINE = pa.schema(
    [("sx_doc", pa.int64()), ("sx_body", pa.int64()), ("first", pa.int32()), ("last", pa.int32()), ("right", pa.binary()), ("left", pa.binary()), ("lo", pa.int16()), ("hi", pa.int16()), ("open", pa.int16())]
    + [("part", pa.int32()), ("place", pa.int16()), ("r", pa.int16()), ("l", pa.int16())]
)
LINE_SQL = "sx_doc long, sx_body long, first int, last int, right binary, left binary, lo short, hi short, open short, part int, place short, r short, l short"
SUFFIX = ["sx_doc", "sx_body", "first", "right", "left", "lo", "hi", "open"]


def sliding_argmin(values: np.ndarray, width: int) -> np.ndarray:
    """Place of the least value in each window of width values; the leftmost of those that agree but for PLACE_BITS bits."""
    low = np.uint64((1 << PLACE_BITS) - 1)
    n = len(values)
    marked = (values & ~low) | np.arange(n, dtype=np.uint64)
    full = -(-n // width) * width
    rows = np.full(full, np.iinfo(np.uint64).max, np.uint64)
    rows[:n] = marked
    rows = rows.reshape(-1, width)
    ahead = np.minimum.accumulate(rows, axis=1).ravel()
    behind = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    count = n - width + 1
    return (np.minimum(behind[:count], ahead[width - 1 : width - 1 + count]) & low).astype(np.int64)


def runs_of(raw: np.ndarray) -> tuple[np.ndarray, ...]:
    """First window, windows, anchor's distance from the first window and anchor's hash of each run, stretch by stretch."""
    count = len(raw) - LENGTH + 1
    parts = []
    for at in range(0, count, 1 << (PLACE_BITS - 1)):
        windows = min(count - at, 1 << (PLACE_BITS - 1))
        prefix = prefix_hashes(raw[at : at + windows + LENGTH - 1])
        places = np.arange(windows + LENGTH - GRAM)
        grams = span_hashes(prefix, places, places + GRAM)
        anchors = sliding_argmin(grams, LENGTH - GRAM + 1)
        first = np.flatnonzero(np.concatenate(([True], anchors[1:] != anchors[:-1])))
        size = np.diff(np.concatenate((first, [windows])))
        parts.append((at + first, size, anchors[first] - first, grams[anchors[first]]))
    if not parts:
        return tuple(np.empty(0, t) for t in (np.int64, np.int64, np.int64, np.uint64))
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def multikey_order(words: np.ndarray) -> np.ndarray:
    """Order of rows of 64-bit signs, by three-way quicksort on one sign at a time."""
    order = np.arange(len(words))
    todo = [(0, len(words), 0)]
    while todo:
        low, high, depth = todo.pop()
        if high - low < 2 or depth == words.shape[1]:
            continue
        own = order[low:high]
        if high - low <= 48:
            few = words[own, depth:]
            differing = (few != few[0]).any(axis=0)
            if differing.any():
                order[low:high] = own[np.lexsort(few[:, differing].T[::-1])]
            continue
        signs = words[own, depth]
        pivot = np.sort(signs[[0, len(signs) // 4, len(signs) // 2, -(len(signs) // 4), -1]])[2]
        less, more = signs < pivot, signs > pivot
        a, b = int(less.sum()), int(more.sum())
        if a or b:
            order[low:high] = np.concatenate((own[less], own[~less & ~more], own[more]))
        todo += [(low, low + a, depth), (low + a, high - b, depth + 1), (high - b, high, depth)]
    return order


def padded(column: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Byte strings as rows of width bytes with zeros behind, and their lengths."""
    offsets = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    lengths = np.diff(offsets)
    out = np.zeros((len(column), width), np.uint8)
    if lengths.any():
        out[np.arange(width) < lengths[:, None]] = np.frombuffer(column.buffers()[2], np.uint8)[offsets[0] : offsets[-1]]
    return out, lengths.astype(np.int16)


def in_common(strings: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Bytes that each row of padded strings has in common with the next one."""
    differs = strings[1:] != strings[:-1]
    first = np.where(differs.any(axis=1), differs.argmax(axis=1), strings.shape[1]) if len(strings) > 1 else np.empty(0)
    return np.minimum(first, np.minimum(lengths[1:], lengths[:-1])).astype(np.int16)


def settled(lo: np.ndarray, hi: np.ndarray, open_: np.ndarray, r: np.ndarray, l: np.ndarray, by: str) -> tuple[np.ndarray, ...]:
    """What two neighbours settle for each suffix: windows in common with either, and the windows that are still open.

    r and l, [2, n], are the bytes in common to the right and left, -1 without a neighbour; returned are least and
    greatest windows [2, n] and first and last open ones (in order `by` one side, no other suffix has more in common there).
    """
    least, greatest = np.maximum(lo, LENGTH - r), np.minimum(hi, l)
    if by == "right":
        begin, end = np.maximum(open_, LENGTH - r.max(axis=0)), hi
    else:
        begin, end = open_, np.minimum(hi, l.max(axis=0))
    turn = np.argsort(least, axis=0, kind="stable")
    for a, z in zip(np.take_along_axis(least, turn, axis=0), np.take_along_axis(greatest, turn, axis=0), strict=True):
        begin = np.where((a <= begin) & (z >= begin), z + 1, begin)
    return least, greatest, begin, end


def lines(n: int, **columns) -> pa.RecordBatch:
    """n rows of LINE; columns that are not given are null."""
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) if f.name in columns else pa.nulls(n, f.type) for f in LINE], schema=LINE)


def found_in(doc: np.ndarray, body: np.ndarray, anchor: np.ndarray, least: np.ndarray, greatest: np.ndarray, wanted: np.ndarray) -> pa.RecordBatch:
    """Lines for the windows in common of the wanted suffixes; the second range is left out where the first holds it."""
    some = (least <= greatest) & wanted
    some[1] &= ~(some[0] & (least[0] <= least[1]) & (greatest[0] >= greatest[1]))
    side, at = np.nonzero(some)
    return lines(len(at), sx_doc=doc[at], sx_body=body[at], first=anchor[at] - greatest[side, at], last=anchor[at] - least[side, at])


def sorted_bucket(rows: pa.RecordBatch, part: int, by: str) -> Iterator[pa.RecordBatch]:
    """Sort a bucket's suffixes by one side and then the other, compare neighbours, and send what is found, open or outermost."""
    right, right_length = padded(rows["right"], LENGTH)
    left, left_length = padded(rows["left"], BEFORE)
    signs = {"right": (right.view(">u8"), right_length[:, None]), "left": (left.view(">u8"), left_length[:, None])}
    order = multikey_order(np.concatenate([x.astype(np.uint64) for side in (by, "left" if by == "right" else "right") for x in signs[side]], axis=1))
    del signs
    right, left, right_length, left_length = right[order], left[order], right_length[order], left_length[order]
    r, l = in_common(right, right_length), in_common(left, left_length)
    del right, left
    rows = rows.take(pa.array(order))
    doc, body, anchor, lo, hi, open_ = (rows[c].to_numpy() for c in ("sx_doc", "sx_body", "first", "lo", "hi", "open"))
    n, none = len(order), np.full(1, -1, np.int16)
    both_r, both_l = (np.stack((np.concatenate((none, x)), np.concatenate((x, none)))) for x in (r, l))
    least, greatest, begin, end = settled(lo, hi, open_, both_r, both_l, by)
    edge = np.zeros(n, bool)
    edge[[0, -1]] = True
    yield found_in(doc, body, anchor, least, greatest, (open_ <= hi) & ~edge)
    send = begin <= end
    if by == "right":
        # Partners of open suffixes: one of each kind in their groups, and in those that may go on in the next bucket.
        group = np.cumsum(np.concatenate(([False], r < GRAM)))
        wanted = np.bincount(group, weights=send, minlength=group[-1] + 1) > 0
        wanted[[0, -1]] = True
        again = np.concatenate(([False], (r == right_length[1:]) & (r == right_length[:-1]) & (l == left_length[1:]) & (l == left_length[:-1])))
        send = wanted[group] & ~again
    at = np.flatnonzero(send & ~edge)
    sent = rows.take(pa.array(at))
    yield lines(len(at), **{c: sent[c] for c in SUFFIX[:-3]}, lo=lo[at], hi=(hi if by == "right" else end)[at], open=begin[at])
    at = np.unique([0, n - 1])
    sent = rows.take(pa.array(at))
    inner = [min(i, n - 2) for i in (0, n - 2)][: len(at)] if n > 1 else []
    own = lambda x: x[inner] if inner else np.full(len(at), -1)
    yield lines(len(at), **{c: sent[c] for c in SUFFIX}, part=np.full(len(at), part), place=np.arange(len(at)), r=own(r), l=own(l))


def shared_start(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    differs = np.flatnonzero(np.frombuffer(a, np.uint8)[:n] != np.frombuffer(b, np.uint8)[:n])
    return int(differs[0]) if len(differs) else n


def met(rows: list[dict], by: str) -> Iterator[pa.RecordBatch]:
    """Compare outermost suffixes, by part and place, across buckets, and send what is found and the suffixes (in order right all, as partners)."""
    if not rows:
        return
    pairs = np.full((2, 2, len(rows)), -1, np.int16)  # right or left, neighbour before or behind
    for j, (row, behind) in enumerate(zip(rows, rows[1:], strict=False)):
        if row["part"] == behind["part"]:  # the first and last of a bucket, each with what it shares with its neighbour inside
            pairs[:, 1, j], pairs[:, 0, j + 1] = (row["r"], row["l"]), (behind["r"], behind["l"])
        else:
            pairs[:, 1, j] = pairs[:, 0, j + 1] = [shared_start(row[c], behind[c]) for c in ("right", "left")]
    doc, body, anchor, lo, hi, open_ = (np.array([x[c] for x in rows]) for c in ("sx_doc", "sx_body", "first", "lo", "hi", "open"))
    least, greatest, begin, end = settled(lo, hi, open_, *pairs, by)
    yield found_in(doc, body, anchor, least, greatest, open_ <= hi)
    at = np.flatnonzero((begin <= end) | (by == "right"))
    some = {c: [rows[i][c] for i in at] for c in SUFFIX[:-3]}
    yield lines(len(at), **some, lo=lo[at], hi=(hi if by == "right" else end)[at], open=begin[at])


def text_rows(documents: DataFrame) -> DataFrame:
    """doc_id and text with `sx_doc` and `sx_body`, which name a text, and its bytes in `sx_raw`."""
    raw = F.coalesce(F.col("text").cast("binary"), F.lit(b""))
    return documents.withColumns({"sx_doc": F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))), "sx_body": F.xxhash64(raw), "sx_raw": raw})


def candidates(texts: DataFrame, work: Workspace) -> DataFrame:
    """(sx_doc, sx_body, parts): runs (at, size, offset) of each text whose anchors' hashes occur elsewhere too."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in bounded(batches, "sx_raw"):
            docs, bodies = batch["sx_doc"].to_numpy(), batch["sx_body"].to_numpy()
            found, owner = [], []
            for i, raw in enumerate(batch["sx_raw"]):
                runs = runs_of(np.frombuffer(raw.as_buffer(), np.uint8))
                if len(runs[0]):
                    found.append(runs)
                    owner.append(np.full(len(runs[0]), i))
            if found:
                at, size, offset, gram = (np.concatenate(x) for x in zip(*found, strict=True))
                own = np.concatenate(owner)
                columns = (docs[own], bodies[own], at.astype(np.int32), size.astype(np.int16), offset.astype(np.int16), gram.view(np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["sx_doc", "sx_body", "at", "size", "offset", "gram"])

    runs = work.keep(texts.mapInArrow(scan, "sx_doc long, sx_body long, at int, size short, offset short, gram long"), "runs")
    grams = work.keep(runs.groupBy("gram").agg(F.count("*").alias("n")).where("n > 1"), "grams")
    sizes = grams.agg(F.count("*").alias("all"), F.count_if(F.col("n") > HOT).alias("hot")).first()
    if sizes["all"] <= BROADCAST_GRAMS or sizes["hot"] > BROADCAST_GRAMS:
        some = runs.join(maybe_broadcast(grams, sizes["all"], BROADCAST_GRAMS), "gram", "left_semi")
    else:
        hot = F.broadcast(grams.where(F.col("n") > HOT))
        cold = runs.join(hot, "gram", "left_anti").join(grams.where(F.col("n") <= HOT), "gram", "left_semi")
        some = runs.join(hot, "gram", "left_semi").unionByName(cold.select(runs.columns))
    return work.keep(some.groupBy("sx_doc", "sx_body").agg(F.collect_set(F.struct("at", "size", "offset")).alias("parts")), "wanted")


def cut_out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Suffixes of the parts of texts; of those that agree in all bytes one goes on, and the windows of all of them are sent as found."""
    held: dict[tuple, list] = {}
    found: list[tuple] = []
    size = 0

    def sent() -> Iterator[pa.RecordBatch]:
        if found:
            doc, body, first, last = zip(*found, strict=True)
            yield lines(len(found), sx_doc=doc, sx_body=body, first=first, last=last)
        if held:
            doc, body, at, n, several = zip(*held.values(), strict=True)
            hi = np.array([offset for offset, _ in held])
            lo = hi - np.array(n) + 1
            sides = {"right": [region[offset:] for offset, region in held], "left": [region[:offset][::-1] for offset, region in held]}
            yield lines(len(held), sx_doc=doc, sx_body=body, first=np.array(at) + hi, lo=lo, hi=hi, open=np.where(several, hi + 1, lo), **sides)

    for batch in bounded(batches, "sx_raw"):
        for doc, body, raw, parts in zip(batch["sx_doc"].to_pylist(), batch["sx_body"].to_pylist(), batch["sx_raw"], batch["parts"], strict=True):
            raw = raw.as_py()
            for at, n, offset in zip(*(parts.values.field(c).to_pylist() for c in ("at", "size", "offset")), strict=True):
                key = (offset, raw[at : at + n + LENGTH - 1])
                own = held.get(key)
                if own is None:
                    held[key] = [doc, body, at, n, False]
                    size += len(key[1])
                    continue
                if not own[4]:
                    found.append((own[0], own[1], own[2], own[2] + n - 1))
                    own[4] = True
                found.append((doc, body, at, at + n - 1))
            if size > HELD_BYTES or len(found) > 100_000:
                yield from sent()
                held, found, size = {}, [], 0
    yield from sent()


def in_order(suffixes: DataFrame, by: str, work: Workspace) -> tuple[DataFrame, DataFrame]:
    """Found ranges and open suffixes (LINE) after a distributed sort by one side."""
    other = "left" if by == "right" else "right"
    spark = suffixes.sparkSession
    total = suffixes.agg(F.coalesce(F.sum(F.length("right") + F.length("left")), F.lit(0)).alias("n")).first()["n"]
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-total // BUCKET_BYTES))
    dealt = suffixes.select(*SUFFIX).repartitionByRange(int(buckets), by, other, "sx_doc", "first").withColumn("bucket", F.spark_partition_id())

    def sort(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(batches).combine_chunks().to_batches() if (batches := list(batches)) else []
        for whole in rows:
            yield from sorted_bucket(whole, whole["bucket"][0].as_py(), by)

    out = work.keep(dealt.mapInArrow(sort, LINE_SQL), f"by-{by}")

    def across(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from met([row for batch in batches for row in batch.to_pylist()], by)

    edges = out.where("part is not null").repartition(1).sortWithinPartitions("part", "place")  # two lines a bucket
    edges = work.keep(edges.mapInArrow(across, LINE_SQL), f"by-{by}-edges")
    every = out.where("part is null").unionByName(edges)
    return every.where("right is null"), every.where("right is not null")


def as_bytes(left: DataFrame, partners: DataFrame) -> DataFrame:
    """Windows (sx_doc, sx_body, first, last) among the open ones that occur twice or more in their groups, compared as bytes."""
    head = F.substring("right", 1, GRAM).alias("head")

    def windows(rows: DataFrame, low: str, high: str) -> DataFrame:
        spread = rows.withColumn("o", F.explode(F.expr(f"case when {low} <= {high} then sequence({low}, {high}) end")))
        return spread.select("sx_doc", "sx_body", (F.col("first") - F.col("o")).alias("first"), "o", F.expr("substring(left, 1, o)").alias("a"), F.expr(f"substring(right, 1, {LENGTH} - o)").alias("b"))

    groups = left.groupBy(head).agg(F.min("open").alias("low"), F.max("hi").alias("high"))
    n = groups.count()
    if n > BROADCAST_GRAMS // 8:  # 44 bytes each; beyond, groups are spread over SALTS places
        groups = groups.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        some = partners.withColumns({"head": head, "salt": F.pmod(F.xxhash64("sx_doc", "first"), F.lit(SALTS)).cast("int")}).join(groups, ["head", "salt"])
    else:
        some = partners.withColumn("head", head).join(F.broadcast(groups), "head")
    twice = windows(some, "greatest(lo, low)", "least(hi, high)").groupBy("o", "a", "b").agg(F.count("*").alias("n")).where("n > 1").drop("n")
    return windows(left, "open", "hi").join(twice, ["o", "a", "b"], "left_semi").select("sx_doc", "sx_body", "first", F.col("first").alias("last"))


def repeated_windows(documents: DataFrame, work: Workspace) -> DataFrame:
    """(sx_doc, sx_body, first, last): ranges of starts of LENGTH-byte strings that also start elsewhere."""
    texts = text_rows(documents.select("doc_id", "text")).select("sx_doc", "sx_body", "sx_raw")
    wanted = candidates(texts, work)
    cut = work.keep(texts.join(wanted, ["sx_doc", "sx_body"]).mapInArrow(cut_out, LINE_SQL), "cut")
    work.drop("runs", "grams", "wanted")
    by_right, opened = in_order(cut.where("right is not null"), "right", work)
    found = [cut.where("right is null"), by_right]
    if not opened.where("open <= hi").isEmpty():
        by_left, left = in_order(opened, "left", work)
        found.append(by_left)
        if not left.isEmpty():
            found.append(as_bytes(left, opened))
    spans = found[0].select("sx_doc", "sx_body", "first", "last")
    for more in found[1:]:
        spans = spans.unionByName(more.select(spans.columns))
    return spans


def covered(length: int, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Which bytes of a text the LENGTH-byte strings that start from first to last cover."""
    steps = np.zeros(length + 1, np.int32)
    np.add.at(steps, first, 1)
    np.add.at(steps, last + LENGTH, -1)
    return np.cumsum(steps[:-1]) > 0


def gone(raw: np.ndarray, spans: pa.Scalar) -> np.ndarray:
    """Which bytes of a text its ranges of repeated windows (null: none) take out."""
    if not spans.is_valid:
        return np.zeros(len(raw), bool)
    return covered(len(raw), *(spans.values.field(c).to_numpy() for c in ("first", "last")))


def with_spans(documents: DataFrame, names: tuple[str, str, str]) -> DataFrame:
    """documents with, under the given names, a text's two identifiers and the ranges of its repeated windows."""
    work = Workspace(documents.sparkSession, "suffix-dedup")
    spans = repeated_windows(documents, work).groupBy("sx_doc", "sx_body").agg(F.collect_list(F.struct("first", "last")).alias("spans"))
    spans = work.keep(spans, "spans").toDF(*names)
    work.drop("cut", *[f"by-{by}{more}" for by in ("right", "left") for more in ("", "-edges")])
    raw = F.coalesce(F.col("text").cast("binary"), F.lit(b""))
    keyed = documents.withColumns({names[0]: F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))), names[1]: F.xxhash64(raw)})
    return keyed.join(spans, [*names[:2]], "left")


def digest(documents: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row.

    Every byte that lies in a LENGTH-byte string which also starts elsewhere, in the same or another row, is
    removed, judged on the input.  Null texts are empty; texts under LENGTH bytes lose nothing; repeated rows lose
    all their strings, as each is elsewhere too.  Null ids are passed on, other columns are not read, an empty
    table gives an empty result.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in bounded(batches, "text"):
            out = []
            for text, spans in zip(batch["text"], batch["spans"], strict=True):
                raw = np.frombuffer(text.as_buffer() if text.is_valid else b"", np.uint8)
                lost = gone(raw, spans)
                kept = raw[~lost].tobytes()
                out.append((len(raw), len(raw) - len(kept), int(lost[:1].sum()) + int((lost[1:] & ~lost[:-1]).sum()), hashlib.sha256(kept).hexdigest()))
            a, b, c, d = zip(*out, strict=True) if out else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(c, pa.int64()), pa.array(d, pa.string())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    rows = with_spans(documents.select("doc_id", "text"), ("doc", "body", "spans")).select("doc_id", "text", "spans")
    return rows.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def strip(documents: DataFrame) -> DataFrame:
    """documents with what digest removes taken out of text, and n_chars counted anew where it exists.

    Bytes of a character that a removal cuts are dropped; a null text stays null.  All columns are kept, whatever
    their names; repeated rows, null ids and an empty table are as in digest.
    """
    names = tuple(free_name(documents, name) for name in ("sx_doc", "sx_body", "sx_spans"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in bounded(batches, "text"):
            texts = []
            for text, spans in zip(batch["text"], batch[names[2]], strict=True):
                raw = np.frombuffer(text.as_buffer() if text.is_valid else b"", np.uint8)
                texts.append(raw[~gone(raw, spans)].tobytes().decode("utf-8", "ignore") if spans.is_valid else text.as_py())
            columns = {name: batch[name] for name in batch.schema.names if name != names[2]} | {"text": pa.array(texts, pa.string())}
            if "n_chars" in columns:
                columns["n_chars"] = pa.array([None if t is None else len(t) for t in texts], pa.int64())
            yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    rows = with_spans(documents, names).select(*documents.columns, names[2])
    if "n_chars" in documents.columns:
        rows = rows.withColumn("n_chars", F.col("n_chars").cast("long"))
    return rows.mapInArrow(run, rows.drop(names[2]).schema)
