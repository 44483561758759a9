"""Near-duplicates by a chosen-path similarity join over minhash signatures.

Each text becomes a set of word shingles and SIGNATURE minwise hashes of it; texts with the same set are one
from here on.  TREES independent trees branch the sets: a node chooses a signature place by its own path and
sends a set to the child of the value there, so sets of similarity s stay together with chance s a level.
A node of at most SMALL sets is a leaf; so is one in which the sets outside its largest component meet its sets
in at most LEAF_BLOCKS blocks of SMALL by SMALL.  A larger one branches.  Sets that reached greater depths, where a
pair stays together in fewer trees, go through TREES more at a time, until trees_for() their depth are done and a
pair is parted in all of them with a chance of at most MISS.

The first trees begin with a pass that links every set of a first-level node with the node's smallest id.  Nodes whose sets are then
all in one component need nothing more, which settles large groups of copies without comparing all pairs.
Only nodes of several components branch further.  What is large at the greatest depth is compared in
blocks, members of other components with all.  In the leaves every set is first linked with the likeliest
set of another component, twice, so that groups grow together; then all pairs between the components that
are left are compared.  A pair is only looked at in the first tree that has it in a leaf.  Every link is
confirmed on the full shingle sets.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from worldtop.llm.components import components
from worldtop.llm.shared import BROADCAST_ROWS, Workspace, bounded, free_name, maybe_broadcast, mix64, shingle_set

SIGNATURE, TREES, DEPTH, SMALL = 64, 16, 8, 1024
#: Blocks of SMALL by SMALL sets in which a larger node is compared without branching.
LEAF_BLOCKS = 8
#: Rows of a node from which it is joined apart from the others.
HOT = 10_000
#: Chance, at most, with which a pair at exactly the similarity is parted in all trees.
MISS = 2e-4
#: Rounds in which each set is linked with one other, and the proposals of each leaf for it.
ROUNDS, PROPOSALS = 2, 3
#: Rivals of a set in a leaf up to which it meets each by itself; with more, the leaf's sets meet in one place.
FEW = 8


def least_agreement(per_cent: int) -> int:
    """Signature places in which pairs of that similarity agree, but for one in some 75,000."""
    s = per_cent / 100
    return int(SIGNATURE * (s - 4.2 * np.sqrt(s * (1 - s) / SIGNATURE)))


def sketch(documents: DataFrame, width: int) -> DataFrame:
    """doc_id, n_shingles, two hashes of the whole set, signature (array of int)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rng = np.random.default_rng(11)
        factors = rng.integers(1, 1 << 62, SIGNATURE, dtype=np.uint64) | np.uint64(1)
        for batch in bounded(batches, "text"):
            sizes, first, second, signatures = [], [], [], []
            for text in batch["text"]:
                hashes = shingle_set(text.as_py(), width)
                sizes.append(len(hashes))
                first.append(np.bitwise_xor.reduce(mix64(hashes + np.uint64(1))) if len(hashes) else np.uint64(0))
                second.append(np.add.reduce(mix64(hashes ^ np.uint64(0x5DEECE66D))) if len(hashes) else np.uint64(0))
                least = np.full(SIGNATURE, np.iinfo(np.uint64).max, np.uint64)
                for at in range(0, len(hashes), 4096):
                    least = np.minimum(least, (hashes[at : at + 4096, None] * factors).min(axis=0))
                signatures.append(mix64(least).astype(np.uint32).view(np.int32))
            flat = np.concatenate(signatures) if signatures else np.empty(0, np.int32)
            yield pa.RecordBatch.from_arrays(
                [
                    batch["doc_id"],
                    pa.array(sizes, pa.int64()),
                    pa.array(np.array(first, np.uint64).view(np.int64)),
                    pa.array(np.array(second, np.uint64).view(np.int64)),
                    pa.ListArray.from_arrays(np.arange(0, len(flat) + 1, SIGNATURE, dtype=np.int32), pa.array(flat)),
                ],
                names=["doc_id", "n_shingles", "h1", "h2", "signature"],
            )

    return documents.select("doc_id", "text").mapInArrow(run, "doc_id long, n_shingles long, h1 long, h2 long, signature array<int>")


def child(node: Column, signature: Column) -> Column:
    """The node below `node` that a signature goes to; the place it looks at follows from the path."""
    return F.xxhash64(node, F.element_at(signature, F.pmod(node, F.lit(SIGNATURE)).cast("int") + 1))


def roots(batch: int = 0) -> Column:
    """Hash of each root of a batch of TREES trees; its first place is another one for each tree, up to SIGNATURE of them."""
    every = SIGNATURE // TREES
    return F.array(*[F.lit(t % TREES * every + batch % every + SIGNATURE * (t + 1)).cast("long") for t in range(batch * TREES, (batch + 1) * TREES)])


def parted(depth: int, trees: int, per_cent: int) -> float:
    """Chance that a pair of that similarity is parted in all of the trees, if its nodes end at that depth, over the places in which its signatures may agree."""
    s = per_cent / 100
    return sum(comb(SIGNATURE, m) * s**m * (1 - s) ** (SIGNATURE - m) * (1 - (m / SIGNATURE) ** depth) ** trees for m in range(least_agreement(per_cent), SIGNATURE + 1))


def trees_for(depth: int, per_cent: int) -> int:
    """Trees, in whole batches, that leave a pair at most MISS as its chance to be parted in all of them."""
    trees = TREES
    while parted(depth, trees, per_cent) > MISS:
        trees += TREES
    return trees


def agreement(a: Column, b: Column) -> Column:
    return F.size(F.filter(F.zip_with(a, b, lambda x, y: x == y), lambda same: same))


def similar(x: np.ndarray, y: np.ndarray, per_cent: int) -> bool:
    """Whether two sorted sets reach the similarity."""
    if 100 * min(len(x), len(y)) < per_cent * max(len(x), len(y)):
        return False
    both = np.concatenate((x, y))
    both.sort(kind="stable")
    common = int((both[1:] == both[:-1]).sum())
    return common > 0 and 100 * common >= per_cent * (len(both) - common)


def verified(pairs: DataFrame, documents: DataFrame, width: int, per_cent: int, work: Workspace, name: str) -> DataFrame:
    """The pairs (a, b) whose full shingle sets reach the similarity.

    Texts travel once to each group of pairs with one b, at most 256 of them; of a text that several rows
    of documents share an id with, all are read.
    """
    part = F.pmod(F.xxhash64("a"), F.greatest(F.lit(1), F.ceil(F.col("n") / 256)))
    sizes = pairs.groupBy("b").agg(F.count("*").alias("n"))
    dealt = pairs.join(sizes, "b").select("a", "b", part.alias("part"))
    wanted = dealt.select(F.col("a").alias("doc_id"), "b", "part").unionByName(dealt.select(F.col("b").alias("doc_id"), "b", "part").distinct())
    wanted = work.keep(wanted, f"{name}-wanted")
    rows = documents.select("doc_id", "text").join(maybe_broadcast(wanted, wanted.count()), "doc_id")
    grouped = rows.repartition("b", "part").sortWithinPartitions("b", "part", F.col("doc_id") != F.col("b"), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, bases = None, []
        for batch in batches:
            found = []
            for a, b, p, text in zip(batch["doc_id"].to_pylist(), batch["b"].to_pylist(), batch["part"].to_pylist(), batch["text"], strict=True):
                own = shingle_set(text.as_py(), width)
                if a == b:
                    bases = [*bases, own] if key == (b, p) else [own]
                    key = (b, p)
                elif key == (b, p) and any(similar(own, base, per_cent) for base in bases):
                    found.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in found], pa.int64()), pa.array([x for _, x in found], pa.int64())], names=["a", "b"])

    return work.keep(grouped.select("doc_id", "b", "part", "text").mapInArrow(run, "a long, b long"), name)


def by_group(batches: Iterator[pa.RecordBatch], work: Callable[[list[dict]], list[tuple]], kinds: dict[str, pa.DataType]) -> Iterator[pa.RecordBatch]:
    """Apply work to the rows of each key, which come together, and send what it returns batch by batch."""

    def sent(rows: list[tuple]) -> pa.RecordBatch:
        columns = list(zip(*rows, strict=True)) or [()] * len(kinds)
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds.values(), strict=True)], names=list(kinds))

    key, rows = None, []
    for batch in batches:
        out = []
        flat = batch["signature"].flatten().to_numpy().reshape(-1, SIGNATURE)
        for row, signature in zip(batch.drop_columns(["signature"]).to_pylist(), flat, strict=True):
            if row["key"] != key and rows:
                out += work(rows)
                rows = []
            key = row["key"]
            rows.append(row | {"signature": signature})
        yield sent(out)
    if rows:
        yield sent(work(rows))


def rivals(rows: list[dict], least: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Each row of a group, with the rows of other components that may be similar and the signature places in which they agree.

    If the group has rows of side 1, only they are given, each with rows of side 0.  Pairs that share a leaf of an
    earlier tree are left to it.
    """
    parts, sides = (np.array([r[c] for r in rows]) for c in ("component", "side"))
    signatures = np.stack([r["signature"] for r in rows])
    earlier = np.array([r["leaves"] for r in rows], np.int64)[:, : rows[0]["tree"]]
    right = np.flatnonzero(sides == 0)
    for i in np.flatnonzero(sides == 1) if sides.any() else range(len(rows)):
        over = right[parts[right] != parts[i]]
        same = (signatures[over] == signatures[i]).sum(axis=1)
        near = same >= least
        over, same = over[near], same[near]
        if earlier.shape[1] and len(over):
            new = ~((earlier[over] == earlier[i]) & (earlier[i] != 0)).any(axis=1)
            over, same = over[new], same[new]
        if len(over):
            yield i, over, same


#: Columns of the groups in which sets are compared; leaves: the leaf of each tree, or 0.
GROUPED = ["key", "tree", "id", "component", "side", "leaves", "signature"]


def placed(nodes: DataFrame) -> DataFrame:
    return nodes.repartition("key").sortWithinPartitions("key", "id")


def proposals(nodes: DataFrame, least: int) -> DataFrame:
    """(own, other, same): the likeliest sets of other components for each, from groups of GROUPED."""

    def work(rows: list[dict]) -> list[tuple]:
        out = []
        for i, others, same in rivals(rows, least):
            best = sorted(zip((-same).tolist(), [rows[j]["id"] for j in others], strict=True))[:PROPOSALS]
            out += [(rows[i]["id"], other, -minus) for minus, other in best]
        return out

    kinds = {"own": pa.int64(), "other": pa.int64(), "same": pa.int64()}
    return placed(nodes).select(*GROUPED).mapInArrow(lambda batches: by_group(batches, work, kinds), "own long, other long, same long")


def exhausted(nodes: DataFrame, tested: DataFrame, documents: DataFrame, least: int, width: int, per_cent: int, work: Workspace, name: str) -> DataFrame:
    """All links (a, b) between components within groups of GROUPED, but for some that others imply.

    Sets with FEW rivals in a group give pairs, which are confirmed once for all groups but if in `tested`.  The
    texts of the others travel to their groups, where all pairs of rivals are compared on their full sets, unless
    links found there have joined their components.
    """

    def open_(rows: list[dict]) -> list[tuple]:
        found = [(i, others.tolist()) for i, others, _ in rivals(rows, least)]
        out = [(*[None] * 2, rows[i]["id"], *[None] * 4, rows[j]["id"]) for i, others in found if len(others) <= FEW for j in others]
        many = [(i, others) for i, others in found if len(others) > FEW]
        some = {i for i, _ in many} | {j for i, others in many if rows[i]["side"] for j in others}
        return out + [(*[rows[i][c] for c in GROUPED], None) for i in sorted(some)]

    kinds = dict(zip([*GROUPED, "other"], (pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.int64()), strict=True))
    schema = "key string, tree int, id long, component long, side int, leaves array<long>, signature array<int>, other long"
    left = work.keep(placed(nodes).select(*GROUPED).mapInArrow(lambda batches: by_group(batches, open_, kinds), schema), f"{name}-open")
    pairs = left.where("other is not null").select(F.greatest("id", "other").alias("a"), F.least("id", "other").alias("b")).distinct()
    pairs = work.keep(pairs.join(tested, ["a", "b"], "left_anti"), f"{name}-pairs-last")
    alone = verified(pairs, documents, width, per_cent, work, f"{name}-edges-pairs")
    left = left.where("other is null").drop("other")

    def compare(rows: list[dict]) -> list[tuple]:
        found, joined = [], {}
        sets: dict[int, np.ndarray] = {}

        def root(x: int) -> int:
            while x in joined:
                x = joined[x]
            return x

        for i, others, _ in rivals(rows, least):
            for j in others.tolist():
                a, b = root(rows[i]["component"]), root(rows[j]["component"])
                if a == b or j < i and rows[i]["side"] == rows[j]["side"]:
                    continue
                for x in (i, j):
                    if x not in sets:
                        sets[x] = shingle_set(rows[x]["text"], width)
                if similar(sets[i], sets[j], per_cent):
                    joined[max(a, b)] = min(a, b)
                    found.append((max(rows[i]["id"], rows[j]["id"]), min(rows[i]["id"], rows[j]["id"])))
        return found

    ids = work.keep(left.select("id").distinct(), f"{name}-open-ids")
    texts = documents.select(F.col("doc_id").alias("id"), "text").join(maybe_broadcast(ids, ids.count()), "id", "left_semi").join(left, "id")
    both = placed(texts).select(*GROUPED, "text")
    grouped = both.mapInArrow(lambda batches: by_group(batches, compare, {"a": pa.int64(), "b": pa.int64()}), "a long, b long").where("a <> b").distinct()
    return work.keep(alone.unionByName(grouped), f"{name}-edges-last")


def links(documents: DataFrame, sets: DataFrame, width: int, per_cent: int, work: Workspace) -> DataFrame:
    """(id, label) of all distinct sets (id, signature) that are linked with another one."""
    least = least_agreement(per_cent)
    level = rooted(sets, 0, work, F.min("id").alias("leader"))
    level = work.keep(level, "level-1")

    stars = level.where("id <> leader").select(F.col("id").alias("a"), F.col("leader").alias("b")).distinct()
    stars = stars.join(sets.select(F.col("id").alias("a"), F.col("signature").alias("sa")), "a").join(sets.select(F.col("id").alias("b"), F.col("signature").alias("sb")), "b")
    tested = work.keep(stars.where(agreement(F.col("sa"), F.col("sb")) >= least).select("a", "b"), "stars")
    edges = verified(tested, documents, width, per_cent, work, "edges-1")
    known = work.keep(components(edges, work, "part-1"), "known")

    deep, batch = None, 0
    while True:
        name = f"trees-{batch}"
        leaves, larges = branched(level, sets, known, work, name)
        groups = leaves[0]
        for more in leaves[1:]:
            groups = groups.unionByName(more)
        every = F.map_from_entries(F.collect_set(F.struct("tree", "node")))
        leaf = groups.groupBy("id").agg(every.alias("m")).select("id", F.transform(F.sequence(F.lit(0), F.lit(TREES - 1)), lambda t: F.coalesce(F.element_at("m", t), F.lit(0).cast("long"))).alias("leaves"))
        groups = work.keep(groups.drop("component", "node").join(leaf, "id"), f"{name}-groups")
        for turn in range(ROUNDS + 1):
            labelled = groups.join(known, "id", "left").withColumn("component", F.coalesce("label", "id")).drop("label")
            mixed = labelled.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("key")
            nodes = labelled.join(mixed, "key").join(sets, "id")
            if turn == ROUNDS:
                found = exhausted(nodes, tested, documents, least, width, per_cent, work, name)
            else:
                pairs = proposals(nodes, least).select("own", "same", F.greatest("own", "other").alias("a"), F.least("own", "other").alias("b")).join(tested, ["a", "b"], "left_anti")
                pairs = work.keep(pairs.groupBy("own").agg(F.max(F.struct("same", "a", "b")).alias("x")).select("x.a", "x.b").distinct(), f"{name}-pairs-{turn}")
                tested = tested.unionByName(pairs)
                found = verified(pairs, documents, width, per_cent, work, f"{name}-edges-{turn}")
            if not found.isEmpty():
                edges = edges.unionByName(found)
                known = work.keep(components(edges, work, f"{name}-part-{turn}"), f"{name}-known-{turn}")
        work.drop(f"{name}-groups", f"{name}-open", f"{name}-open-ids", f"{name}-blocks")

        # Depth of each set: the greatest at which it shared a node, over all trees so far.
        for depth, large in larges:
            reached = large.select("id", F.lit(depth + 1).alias("depth"))
            deep = reached if deep is None else deep.unionByName(reached)
        batch += 1
        further = [d for d in range(1, DEPTH + 1) if trees_for(d, per_cent) > batch * TREES]
        if deep is None or not further:
            return known
        deep = work.keep(deep.groupBy("id").agg(F.max("depth").alias("depth")), f"{name}-deep")
        again = deep.where(F.col("depth") >= further[0]).select("id")
        if again.isEmpty():
            return known
        work.drop(*[f"{name}-{kind}-{depth}" for kind in ("mixed", "level") for depth in range(1, DEPTH + 1)])
        # Nodes of two sets count as well, since only the first trees link them with a leader.
        level = rooted(sets.join(again, "id", "left_semi"), batch, work).withColumn("n", F.greatest("n", F.lit(3)))
        level = work.keep(level, f"trees-{batch}-level-1")


def matched(rows: DataFrame, groups: DataFrame, work: Workspace, name: str) -> DataFrame:
    """rows joined with groups (node, n, ...); where these can't be broadcast, nodes of over HOT rows are joined apart, so that none fills a task."""
    groups = work.keep(groups, name)
    sizes = groups.agg(F.count("*").alias("all"), F.count_if(F.col("n") > HOT).alias("hot")).first()
    if sizes["all"] <= BROADCAST_ROWS or sizes["hot"] > BROADCAST_ROWS:
        return rows.join(maybe_broadcast(groups, sizes["all"]), "node")
    hot = F.broadcast(groups.where(F.col("n") > HOT))
    cold = rows.join(F.broadcast(groups.where(F.col("n") > HOT).select("node")), "node", "left_anti").join(groups.where(F.col("n") <= HOT), "node")
    return rows.join(hot, "node").unionByName(cold)


def rooted(sets: DataFrame, batch: int, work: Workspace, *more: Column) -> DataFrame:
    """(node, id, tree, n) of first-level nodes of a batch of trees that hold several sets, and more of each node."""
    paths = sets.select("id", "signature", F.posexplode(roots(batch)).alias("tree", "root")).select("id", "tree", child(F.col("root"), F.col("signature")).alias("node"))
    counts = paths.groupBy("node").agg(F.count("*").alias("n"), *more).where("n > 1")
    return matched(paths, counts, work, f"trees-{batch}-roots").select("node", "id", "tree", *counts.columns[1:])


def branched(level: DataFrame, sets: DataFrame, known: DataFrame, work: Workspace, name: str) -> tuple[list[DataFrame], list[tuple[int, DataFrame]]]:
    """Groups of leaves of several components, and the nodes of each depth that branched.

    Larger nodes branch as long as they have several components; what is large at the greatest depth goes to blocks.
    """
    leaves, larges, depth = [], [], 1
    while True:
        joined = level.where("n > 2").join(known, "id", "left").select("node", "id", "tree", "n", F.coalesce("label", "id").alias("component"))
        mixed = joined.groupBy("node").agg(F.first("n").alias("n"), F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("node", "n")
        rows = work.keep(matched(joined.drop("n"), mixed, work, f"{name}-nodes-{depth}"), f"{name}-mixed-{depth}")
        leaves.append(rows.where(F.col("n") <= SMALL).select(F.concat(F.lit("leaf"), F.col("node").cast("string")).alias("key"), "node", "id", "tree", "component", F.lit(0).alias("side")))
        large = rows.where(F.col("n") > SMALL)
        if large.isEmpty():
            break
        closed, large = blocks(large, work, f"{name}-{depth}", depth == DEPTH)
        leaves.append(closed)
        if large.isEmpty():
            break
        larges.append((depth, large))
        below = large.join(sets, "id").select("id", "tree", child(F.col("node"), F.col("signature")).alias("node"))
        counts = below.groupBy("node").agg(F.greatest(F.count("*"), F.lit(3)).alias("n"), F.count("*").alias("own")).where("own > 1").drop("own")
        depth += 1
        level = work.keep(matched(below, counts, work, f"{name}-counts-{depth}").select("node", "id", "tree", "n"), f"{name}-level-{depth}")
    return leaves, larges


def blocks(large: DataFrame, work: Workspace, name: str, last: bool) -> tuple[DataFrame, DataFrame]:
    """Groups of the large nodes to compare in blocks, where every member outside the largest component meets every member, and the nodes left.

    Nodes of over LEAF_BLOCKS blocks are left, unless this is the last depth.
    """
    sizes = large.groupBy("node", "component").agg(F.count("*").alias("k"))
    shape = sizes.groupBy("node").agg(F.sum("k").alias("n"), F.max(F.struct("k", (-F.col("component")).alias("minus"))).alias("most"))
    shape = shape.select("node", "n", (-F.col("most.minus")).alias("main"), F.ceil((F.col("n") - F.col("most.k")) / SMALL).alias("across"), F.ceil(F.col("n") / SMALL).alias("along"), (F.col("n") * (F.col("n") - F.col("most.k")) <= LEAF_BLOCKS * SMALL**2).alias("close"))
    rows = matched(large.drop("n"), shape, work, f"{name}-shape")
    rows = work.keep(rows.withColumns({"rest": F.col("component") != F.col("main"), "close": F.lit(True) if last else F.col("close")}), f"{name}-blocks")
    closed = rows.where("close")
    key = lambda i, j: F.concat_ws("-", F.lit("block"), "node", i, j)
    place = F.xxhash64("id", F.lit("block"))
    everyone = closed.select("*", F.explode(F.sequence(F.lit(0), F.col("across").cast("int") - 1)).alias("i")).select(
        key(F.col("i"), F.pmod(place, "along")).alias("key"), "node", "id", "tree", "component", F.lit(0).alias("side")
    )
    rest = closed.where("rest").select("*", F.explode(F.sequence(F.lit(0), F.col("along").cast("int") - 1)).alias("j")).select(
        key(F.pmod(place, "across"), F.col("j")).alias("key"), "node", "id", "tree", "component", F.lit(1).alias("side")
    )
    return everyone.unionByName(rest), rows.where("not close").select("node", "id", "tree", "n", "component")


def near_duplicates(documents: DataFrame, width: int = 5, per_cent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row.

    A text's set holds its distinct shingles of width words (lower-cased A-Z, split at white space); fewer words
    are one shingle, null and wordless texts have none and are linked with nothing.  Texts are linked if 100
    times the shingles they share is per_cent times those either has or more.  component_id is the smallest
    doc_id that a chain of links reaches; the row with it is kept.  Rows of a null id are never linked, have a
    null component and are kept.  Repeated rows repeat.  Ids name texts: if rows of one id differ, each
    is placed by its own text, and a link of one of the texts is a link of the id.
    Other columns are not read; an empty table gives an empty result.
    """
    work = Workspace(documents.sparkSession, "near-dup")
    prints = work.keep(sketch(documents, width), "prints")
    full = prints.where("n_shingles > 0 and doc_id is not null")
    classes = full.groupBy("h1", "h2", "n_shingles").agg(F.min("doc_id").alias("id"))
    classes = work.keep(classes, "classes")
    first = classes.select("h1", "h2", "n_shingles", F.col("id").alias("doc_id"))
    sets = work.keep(full.join(first, ["h1", "h2", "n_shingles", "doc_id"]).groupBy(F.col("doc_id").alias("id"), "h1", "h2").agg(F.first("signature").alias("signature")).select("id", "signature"), "sets")
    labels = work.keep(links(documents, sets, width, per_cent, work), "labels")
    of_class = classes.join(labels, "id", "left").select("h1", "h2", "n_shingles", F.coalesce("label", "id").alias("component_id"))
    out = prints.select("doc_id", "h1", "h2", "n_shingles").join(of_class, ["h1", "h2", "n_shingles"], "left")
    component = F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def deduplicate(documents: DataFrame, width: int = 5, per_cent: int = 80) -> DataFrame:
    """One row of each group of near-duplicates, that with the smallest doc_id, with all columns, whatever their names.

    Of rows that repeat an id, the one with the greatest text stays (of equal ones any).  Rows of a null id and
    null, empty and wordless texts are linked with nothing and stay.  An empty table gives an empty result.
    """
    work = Workspace(documents.sparkSession, "near-dup-kept")
    judged = work.keep(near_duplicates(documents, width, per_cent).select("doc_id", "kept"), "judged")
    gone = judged.where("not kept").select("doc_id").distinct()
    left = documents.join(maybe_broadcast(gone, judged.where("not kept").count()), "doc_id", "left_anti")
    again = work.keep(judged.where("kept and doc_id is not null").groupBy("doc_id").count().where("count > 1").select("doc_id"), "again")
    n = again.count()
    if not n:
        return left.select(*documents.columns)
    several = left.join(maybe_broadcast(again, n), "doc_id", "left_semi")
    place = F.row_number().over(W.partitionBy("doc_id").orderBy(F.col("text").desc_nulls_last()))
    name = free_name(documents, "nd_place")
    first = several.withColumn(name, place).where(F.col(name) == 1)
    return left.join(maybe_broadcast(again, n), "doc_id", "left_anti").select(*documents.columns).unionByName(first.select(*documents.columns))
