"""Benchmark decontamination by SimHash of item-sized windows, in DataFrame operations only.

An item of n words is compared with windows of n words.  Only windows that share enough word shingles with
the benchmark's items of their size can be similar, so the others get no fingerprint (this loses nothing).
A window's 64-bit SimHash is looked up in a multi-index of BLOCKS blocks: every item stands under all values
within BLOCK_RADIUS bits of each of its blocks, so that each pair within RADIUS bits meets in a block
(pigeonhole).  Pairs within RADIUS are then verified by the exact weighted Jaccard similarity of their
shingles, each weighing as often as it occurs.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from worldtop.llm.shared import Workspace, maybe_broadcast

WIDTH, SIMILARITY = 5, 0.8
BLOCKS, BLOCK_BITS, BLOCK_RADIUS = 8, 8, 2
#: Two fingerprints of so many different bits or fewer have a block with BLOCK_RADIUS different bits or fewer.
RADIUS = BLOCKS * (BLOCK_RADIUS + 1) - 1
#: Masks that change at most BLOCK_RADIUS bits of a block.
FLIPS = [sum(1 << b for b in bits) for n in range(BLOCK_RADIUS + 1) for bits in combinations(range(BLOCK_BITS), n)]
#: Items and their shingles are broadcast up to so many words; beyond, joins shuffle.
BROADCAST_WORDS = 2_000_000


def let(value: Column, body) -> Column:
    """body(value), with value computed once for each row."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words(text: Column) -> Column:
    """Lower-cased runs of letters, marks and digits."""
    return F.filter(F.split(F.lower(text), r"[^\p{L}\p{M}\p{N}]+"), lambda w: w != "")


def shingle_hashes(found: Column, width: int) -> Column:
    """Hashes of the shingles of an array of words, in order; fewer words than width are one shingle, none are none."""

    def of(w: Column) -> Column:
        starts = F.sequence(F.lit(1), F.greatest(F.size(w) - (width - 1), F.lit(1)))
        return F.when(F.size(w) > 0, F.transform(starts, lambda i: F.xxhash64(F.slice(w, i, width)))).otherwise(F.array().cast("array<bigint>"))

    return let(found, of)


def simhash(hashes: Column) -> Column:
    """64-bit fingerprint: bit b is set if it is set in more than half of the hashes."""
    votes = F.transform(F.sequence(F.lit(0), F.lit(63)), lambda b: F.aggregate(hashes, F.lit(0), lambda n, h: n + F.call_function("getbit", h, b).cast("int")))
    bits = F.transform(votes, lambda v, b: F.when(v * 2 > F.size(hashes), F.call_function("shiftleft", F.lit(1).cast("bigint"), b)).otherwise(F.lit(0).cast("bigint")))
    return F.aggregate(bits, F.lit(0).cast("bigint"), lambda a, x: a.bitwiseOR(x))


def block(fingerprint: Column, number: Column) -> Column:
    return F.call_function("shiftrightunsigned", fingerprint, number * BLOCK_BITS).bitwiseAND(F.lit((1 << BLOCK_BITS) - 1).cast("bigint")).cast("int")


def shared_weight(a: Column, b: Column) -> Column:
    """Sum over shingles of the lesser of their counts in two arrays."""
    times = lambda array, x: F.size(F.filter(array, lambda y: y == x))
    return F.aggregate(F.array_intersect(a, b), F.lit(0), lambda n, x: n + F.least(times(a, x), times(b, x)))


def leaks(documents: DataFrame, benchmark: DataFrame, width: int = WIDTH, similarity: float = SIMILARITY) -> DataFrame:
    """(doc_id, item_id, similarity): the pairs that reach the similarity, at the document's best window.

    Null ids, null texts and texts without words leak nothing.  A document shorter than an item is one
    window.  Rows of one id and different texts are judged apart and reported under that id; repeated rows
    and items count once; only ids and texts are read.
    """
    work = Workspace(documents.sparkSession, "decontam")
    items = benchmark.where("item_id is not null and text is not null").select("item_id", words(F.col("text")).alias("w")).distinct()
    items = items.select("item_id", F.size("w").alias("n"), shingle_hashes(F.col("w"), width).alias("item")).where("n > 0")
    items = work.keep(items.withColumns({"size": F.size("item"), "code": simhash(F.col("item")), "item_no": F.monotonically_increasing_id()}), "items")
    total = items.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("words"), F.count("*").alias("items")).first()
    within = lambda df: F.broadcast(df) if total["words"] <= BROADCAST_WORDS else df

    known = items.select("n", "size", F.explode("item").alias("h")).distinct()
    docs = documents.where("doc_id is not null and text is not null").select("doc_id", F.xxhash64("text").alias("body"), "text")
    hashed = docs.select("doc_id", "body", shingle_hashes(words(F.col("text")), width).alias("hashes"))
    hits = hashed.select("doc_id", "body", F.posexplode("hashes").alias("at", "h")).join(within(known), "h")
    # A window of some size starts in one stretch of that length and ends in it or the next: its shared shingles lie there.
    home = F.floor(F.col("at") / F.col("size")).cast("int")
    near = hits.select("doc_id", "body", "n", "size", "at", F.explode(F.array(home, home - 1)).alias("part")).where("part >= 0")
    near = near.groupBy("doc_id", "body", "n", "size", "part").agg(F.collect_set("at").alias("ats"))
    near = work.keep(near.groupBy("doc_id", "body").agg(F.collect_list(F.struct("n", "size", "part", "ats")).alias("near")), "near")

    texts = docs.join(maybe_broadcast(near.select("doc_id", "body").distinct(), near.count()), ["doc_id", "body"], "left_semi").dropDuplicates(["doc_id", "body"])
    texts = work.keep(texts.select("doc_id", "body", shingle_hashes(words(F.col("text")), width).alias("hashes")), "texts")
    found = texts.join(near, ["doc_id", "body"])

    def stretch(x: Column) -> Column:
        """Windows of a stretch with enough shared shingles: similarity s needs 2s / (1 + s) of a window's."""
        first, size = x["part"] * x["size"], x["size"]
        last = F.least(F.greatest(F.size("hashes") - size, F.lit(0)), first + size - 1)
        starts = F.when(first <= last, F.sequence(first, last)).otherwise(F.array().cast("array<int>"))
        enough = F.least(F.ceil(F.lit(similarity) * size), F.size("hashes"))
        full = lambda s: F.size(F.filter(x["ats"], lambda at: (at >= s) & (at < s + size))) >= enough
        return F.transform(F.filter(starts, full), lambda s: F.struct(x["n"].alias("n"), F.slice("hashes", s + 1, size).alias("window")))

    windows = found.select("doc_id", F.explode(F.flatten(F.transform("near", stretch))).alias("x")).select("doc_id", "x.n", "x.window").distinct()
    windows = work.keep(windows.withColumns({"print": simhash(F.col("window")), "window_no": F.monotonically_increasing_id()}), "windows")

    # Numbers and fingerprints meet in the index; shingles follow for pairs within the radius only.
    numbers = F.explode(F.sequence(F.lit(0), F.lit(BLOCKS - 1)))
    index = items.select("item_no", "n", "code", numbers.alias("block"))
    index = index.select("*", F.explode(F.array(*[block(F.col("code"), F.col("block")).bitwiseXOR(F.lit(m)) for m in FLIPS])).alias("value"))
    probes = windows.select("window_no", "n", "print", numbers.alias("block")).withColumn("value", block(F.col("print"), F.col("block")))
    pairs = probes.join(maybe_broadcast(index, total["items"] * BLOCKS * len(FLIPS)), ["n", "block", "value"])
    apart = F.col("print").bitwiseXOR(F.col("code"))
    nearby = lambda j: F.bit_count(block(apart, j)) <= BLOCK_RADIUS
    pairs = pairs.where(F.bit_count(apart) <= RADIUS).where(~F.exists(F.sequence(F.lit(0), F.lit(BLOCKS - 1)), lambda j: (j < F.col("block")) & nearby(j)))
    pairs = pairs.select("window_no", "item_no").join(within(items.select("item_no", "item_id", "item")), "item_no").join(windows.select("window_no", "doc_id", "window"), "window_no")
    pairs = pairs.withColumn("common", shared_weight(F.col("window"), F.col("item")))
    ratio = F.col("common") / (F.size("window") + F.size("item") - F.col("common"))
    return pairs.where(ratio >= similarity).groupBy("doc_id", "item_id").agg(F.max(ratio).alias("similarity"))


def judge(documents: DataFrame, benchmark: DataFrame, width: int = WIDTH, similarity: float = SIMILARITY) -> DataFrame:
    """doc_id, contaminated, n_items, item_id (the most similar, then smallest), similarity (6 places) of every row.

    Documents that leak nothing (see leaks) have false, 0 and nulls, as have rows of a null id and null, empty
    and wordless texts.  Rows that repeat an id share its result.  Other columns are not read, an empty
    table gives an empty result, and an empty benchmark contaminates nothing.
    """
    best = F.max(F.struct("similarity", (-F.col("item_id")).alias("minus"))).alias("best")
    found = leaks(documents, benchmark, width, similarity).groupBy("doc_id").agg(F.count("*").alias("n_items"), best)
    rows = documents.select("doc_id").join(found, "doc_id", "left")
    return rows.select(
        "doc_id",
        F.col("n_items").isNotNull().alias("contaminated"),
        F.coalesce("n_items", F.lit(0)).alias("n_items"),
        (-F.col("best.minus")).alias("item_id"),
        F.round("best.similarity", 6).alias("similarity"),
    )


def clean(documents: DataFrame, benchmark: DataFrame, width: int = WIDTH, similarity: float = SIMILARITY) -> DataFrame:
    """The rows of documents that leak no item, with all their columns, whatever their names.

    Rows of a null id and null, empty and wordless texts stay; of an id whose texts differ, all rows go if one
    leaks.  Repeated rows stay or go together; an empty table gives an empty result.
    """
    work = Workspace(documents.sparkSession, "decontam-clean")
    leaked = work.keep(leaks(documents, benchmark, width, similarity).select("doc_id").distinct(), "leaked")
    return documents.join(maybe_broadcast(leaked, leaked.count()), "doc_id", "left_anti").select(*documents.columns)
