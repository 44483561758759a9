"""Approximate nearest neighbours by largest inner product: a robust-pruned directed graph for each shard.

Rows are dealt to shards of about SHARD_ROWS by a hash of their id, and within a shard by the power of two of
their length.  Equal vectors are one node.  One more coordinate makes all nodes equally long, so the largest
inner product is the least distance; in a shard of like lengths this leaves distances well apart.
Nodes enter in batches: a greedy beam search proposes neighbours, robust pruning drops those that a kept
neighbour is ALPHA times nearer to, and back edges are pruned alike.  A beam search then answers each query
in each shard, and the shards' best are merged.  Every row is indexed.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from worldtop.llm.shared import Workspace

SHARD_ROWS, QUERY_BLOCK = 16_384, 32_768
DEGREE, BEAM, ALPHA = 32, 64, 1.2
SEARCH_BEAM = 128
BATCH = 256


def beam_search(points: np.ndarray, graph: np.ndarray, entry: int, queries: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids of the nearest points that a greedy search finds for each query (-1: none), and those it went through.

    points has one more row, far from everything, that -1 in graph stands for.
    """
    n, b = len(points) - 1, len(queries)
    rows = np.arange(b)
    seen = np.zeros((b, n + 1), bool)
    seen[:, n] = True
    ids = np.full((b, beam), n, np.int64)
    far = np.full((b, beam), np.inf, np.float32)
    done = np.ones((b, beam), bool)
    ids[:, 0], done[:, 0] = entry, False
    far[:, 0] = ((queries - points[entry]) ** 2).sum(axis=1)
    seen[:, entry] = True
    norms = (points**2).sum(axis=1)
    own = (queries**2).sum(axis=1)
    went = []
    active = rows
    while len(active):
        at = np.where(done[active], np.inf, far[active]).argmin(axis=1)
        done[active, at] = True
        node = ids[active, at]
        step = np.full(b, n)
        step[active] = node
        went.append(step)
        near = graph[node]
        new = ~seen[active[:, None], near]
        seen[active[:, None], near] = True
        d = norms[near] + own[active, None] - 2 * np.einsum("brd,bd->br", points[near], queries[active], optimize=True)
        d = np.where(new, d, np.inf).astype(np.float32)
        every = np.concatenate((far[active], d), axis=1)
        order = np.argpartition(every, beam - 1, axis=1)[:, :beam]
        far[active] = np.take_along_axis(every, order, axis=1)
        ids[active] = np.take_along_axis(np.concatenate((ids[active], near), axis=1), order, axis=1)
        done[active] = np.take_along_axis(np.concatenate((done[active], ~new), axis=1), order, axis=1)
        active = active[(~done[active] & np.isfinite(far[active])).any(axis=1)]
    return np.where(np.isfinite(far), ids, -1), np.stack(went, axis=1)


def robust_prune(points: np.ndarray, nodes: np.ndarray, candidates: np.ndarray) -> np.ndarray:
    """DEGREE diverse neighbours of each node among its candidates (len(points) - 1: none)."""
    n = len(points) - 1
    candidates = np.sort(candidates, axis=1)
    candidates[:, 1:][candidates[:, 1:] == candidates[:, :-1]] = n
    candidates[candidates == nodes[:, None]] = n
    away = ((points[candidates] - points[nodes][:, None]) ** 2).sum(axis=2)
    away[candidates == n] = np.inf
    width = min(candidates.shape[1], 4 * DEGREE)
    order = np.argsort(away, axis=1, kind="stable")[:, :width]
    candidates, away = np.take_along_axis(candidates, order, axis=1), np.take_along_axis(away, order, axis=1)
    vectors = points[candidates]
    norms = (vectors**2).sum(axis=2)
    alive = np.isfinite(away)
    out = np.full((len(nodes), DEGREE), n, np.int64)
    rows = np.arange(len(nodes))
    for r in range(DEGREE):
        some = alive.any(axis=1)
        if not some.any():
            break
        pick = alive.argmax(axis=1)
        out[some, r] = candidates[rows[some], pick[some]]
        chosen = vectors[rows, pick]
        between = norms + (chosen**2).sum(axis=1)[:, None] - 2 * np.einsum("bcd,bd->bc", vectors, chosen, optimize=True)
        alive &= ~((ALPHA**2 * between <= away) & some[:, None])
        alive[rows[some], pick[some]] = False
    return out


def build_graph(points: np.ndarray, seed: int = 5) -> tuple[np.ndarray, int]:
    """Neighbours of each node, and the entry node; points has the far row."""
    n = len(points) - 1
    graph = np.full((n + 1, DEGREE), n, np.int64)
    centre = points[:n].mean(axis=0)
    entry = int(((points[:n] - centre) ** 2).sum(axis=1).argmin())
    order = np.random.default_rng(seed).permutation(n)
    order = np.concatenate(([entry], order[order != entry]))
    at = 1
    while at < n:
        batch = order[at : at + min(BATCH, max(1, at))]
        found, went = beam_search(points, graph, entry, points[batch], BEAM)
        graph[batch] = robust_prune(points, batch, np.concatenate((np.where(found < 0, n, found), went), axis=1))
        back = np.stack((graph[batch].ravel(), np.repeat(batch, DEGREE)))
        back = back[:, back[0] < n]
        back = back[:, np.argsort(back[0], kind="stable")]
        heads, first, count = np.unique(back[0], return_index=True, return_counts=True)
        place = np.arange(back.shape[1]) - np.repeat(first, count)
        used = (graph[heads] < n).sum(axis=1)
        for low, high in ((0, DEGREE), (DEGREE, 4 * DEGREE), (4 * DEGREE, n + DEGREE)):
            own = (used + count > low) & (used + count <= high)
            if not own.any():
                continue
            width = int((used + count)[own].max())
            wide = np.full((int(own.sum()), max(width, DEGREE)), n, np.int64)
            wide[:, :DEGREE] = np.sort(graph[heads[own]], axis=1)
            line = np.full(len(heads), -1)
            line[own] = np.arange(own.sum())
            of = np.repeat(np.arange(len(heads)), count)
            mine = own[of]
            wide[line[of[mine]], used[of[mine]] + place[mine]] = back[1, mine]
            graph[heads[own]] = wide[:, :DEGREE] if high == DEGREE else robust_prune(points, heads[own], wide)
        at += len(batch)
    return graph[:n], entry


def lifted(vectors: np.ndarray) -> np.ndarray:
    """Vectors with a coordinate that makes all of one length, and a far row at the end."""
    long = vectors.astype(np.float64)
    norms = (long**2).sum(axis=1)
    top = norms.max()
    scale = np.sqrt(top) or 1.0
    extra = np.sqrt(np.maximum(top - norms, 0))
    return np.vstack((np.column_stack((long, extra)) / scale, np.full(vectors.shape[1] + 1, 1e4))).astype(np.float32)


def usable(embedding: Column) -> Column:
    """Not null, not zero, every component finite."""
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    return F.coalesce(F.forall(embedding, finite) & F.exists(embedding, lambda x: x != 0), F.lit(False))


def index_shard(rows: pa.Table) -> pa.Table:
    """One row that holds a shard: distinct vectors, ids of each (ascending), graph and entry."""
    ids = rows["vec_id"].to_numpy()
    vectors = np.stack(rows["embedding"].to_numpy()).astype(np.float64) + 0.0  # -0.0 and 0.0 are one
    order = np.argsort(ids, kind="stable")
    ids, vectors = ids[order], vectors[order]
    whole = np.ascontiguousarray(vectors).view(f"V{vectors.shape[1] * 8}").ravel()
    _, first, inverse = np.unique(whole, return_index=True, return_inverse=True)
    nodes = vectors[first]
    by_node = np.argsort(inverse, kind="stable")
    graph, entry = build_graph(lifted(nodes))
    blobs = [x.tobytes() for x in (nodes, ids[by_node], np.bincount(inverse), graph.astype(np.int32))]
    return pa.table({k: rows[k][:1] for k in ("shard", "dims", "band")} | {"entry": [entry]} | {k: pa.array([v], pa.large_binary()) for k, v in zip(("vectors", "ids", "counts", "graph"), blobs, strict=True)})


def search_shard(index: pa.Table, queries: pa.Table, k: int, beam: int) -> Iterator[tuple[int, int, float]]:
    """The k best rows of a shard for each query, the query's own id left out."""
    dims = index["dims"][0].as_py()
    nodes = np.frombuffer(index["vectors"][0].as_py(), np.float64).reshape(-1, dims)
    ids, counts = (np.frombuffer(index[c][0].as_py(), np.int64) for c in ("ids", "counts"))
    starts = np.cumsum(counts) - counts
    points = lifted(nodes)
    graph = np.vstack((np.frombuffer(index["graph"][0].as_py(), np.int32).reshape(len(nodes), -1), np.full((1, DEGREE), len(nodes)))).astype(np.int64)
    asked = queries["vec_id"].to_numpy()
    vectors = np.stack(queries["embedding"].to_numpy()).astype(np.float64)
    scale = np.sqrt((vectors**2).sum(axis=1, keepdims=True))
    probes = np.column_stack((vectors / scale, np.zeros(len(vectors)))).astype(np.float32)
    for at in range(0, len(asked), BATCH):
        found, _ = beam_search(points, graph, index["entry"][0].as_py(), probes[at : at + BATCH], beam)
        for query, vector, hits in zip(asked[at : at + BATCH], vectors[at : at + BATCH], found, strict=True):
            hits = hits[hits >= 0]
            scores = nodes[hits] @ vector
            out = []
            for j in np.argsort(-scores, kind="stable"):
                if len(out) > k and scores[j] < out[k][0]:
                    break
                own = ids[starts[hits[j]] : starts[hits[j]] + counts[hits[j]]][: k + 1]
                out += [(scores[j], int(i)) for i in own]
            out = sorted(((s, i) for s, i in out if i != query), key=lambda x: (-x[0], x[1]))[:k]
            for score, i in out:
                yield int(query), i, float(score)


def nearest(embeddings: DataFrame, every: int = 20, k: int = 20, beam: int = SEARCH_BEAM) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest found of each row whose vec_id is divisible by `every`.

    Nearness is the inner product in double precision, ties go to the smaller id, a query's own id is left out.
    Vectors that are null, zero or hold a null or non-finite component take no part, nor do null ids.  Vectors
    of different lengths are never compared.  Rows that repeat an id count once, with their best score.  Fewer
    candidates than k give as many rows; an empty table gives an empty result; other columns are not read.
    """
    spark = embeddings.sparkSession
    work = Workspace(spark, "ann")
    rows = embeddings.where(F.col("vec_id").isNotNull() & usable(F.col("embedding"))).select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", F.size("embedding").alias("dims"))
    norm = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    sizes = rows.agg(F.count("*").alias("n"), F.count_if(F.col("vec_id") % every == 0).alias("q")).first()
    shards, blocks = max(1, -(-sizes["n"] // SHARD_ROWS)), max(1, -(-sizes["q"] // QUERY_BLOCK))
    placed = rows.withColumns({"shard": F.pmod(F.xxhash64("vec_id"), F.lit(shards)), "band": F.floor(F.log2(norm) / 2 + 0.5).cast("int")})
    schema = "shard long, dims int, band int, entry long, vectors binary, ids binary, counts binary, graph binary"
    shown = pa.schema([("shard", pa.int64()), ("dims", pa.int32()), ("band", pa.int32()), ("entry", pa.int64()), *((c, pa.binary()) for c in ("vectors", "ids", "counts", "graph"))])
    index = work.keep(placed.groupBy("shard", "dims", "band").applyInArrow(lambda t: index_shard(t).cast(shown), schema), "index")

    # A line for each shard meets the queries of its length, in blocks.
    key = ["shard", "dims", "band", "block"]
    places = index.groupBy("dims").agg(F.collect_list(F.struct("shard", "band")).alias("places"))
    asked = rows.where(F.col("vec_id") % every == 0).withColumn("block", F.pmod(F.xxhash64("vec_id", F.lit("q")), F.lit(blocks)))
    queries = asked.join(places, "dims").select("vec_id", "embedding", "dims", "block", F.explode("places").alias("place")).select("vec_id", "embedding", "dims", "block", "place.*")
    copies = index.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("block"))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = list(search_shard(left, right, k, beam)) if left.num_rows and right.num_rows else []
        columns = zip(*out, strict=True) if out else ((), (), ())
        return pa.table([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int64(), pa.float64()), strict=True)], names=["query_id", "vec_id", "score"])

    found = copies.groupBy(*key).cogroup(queries.groupBy(*key)).applyInArrow(run, "query_id long, vec_id long, score double")
    best = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return best.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
