"""Near-duplicates, substring dedup, nearest neighbours, decontamination, mixing and the pipeline against brute force."""

import hashlib
import random
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tests.llm.test_filters import ODD, odd_documents
from worldtop.llm import ann, components, decontam, mixing, near_dup, suffix_dedup
from worldtop.llm.queries import MIX
from worldtop.llm.shared import Workspace, shingle_set

SF = "/root/testdata/sf0.01"


def brute_components(texts, width, per_cent=80):
    sets = []
    for t in texts.values():
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({i: i + 32 for i in range(65, 91)}))
        sets.append(set() if not w else {tuple(w)} if len(w) < width else {tuple(w[i : i + width]) for i in range(len(w) - width + 1)})
    ids = list(texts)
    label = dict(zip(ids, ids, strict=True))
    changed = True
    links = [(ids[i], ids[j]) for i in range(len(ids)) for j in range(i) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= per_cent * len(sets[i] | sets[j])]
    while changed:
        changed = False
        for a, b in links:
            low = min(label[a], label[b])
            changed = changed or label[a] != low or label[b] != low
            label[a] = label[b] = low
    return label, dict(zip(ids, map(len, sets), strict=True))


def family(rnd, n, words=60, edits=6):
    """Texts that differ from a base by some words each."""
    vocabulary = [f"w{i}" for i in range(500)]
    base = [rnd.choice(vocabulary) for _ in range(words)]
    for _ in range(n):
        text = list(base)
        for _ in range(rnd.randint(0, edits)):
            text[rnd.randrange(words)] = rnd.choice(vocabulary)
        yield " ".join(text)


@pytest.mark.parametrize("small", [128, 4])
def test_near_duplicates(spark, small, monkeypatch):
    monkeypatch.setattr(near_dup, "SMALL", small)
    monkeypatch.setattr(near_dup, "FEW", 2 if small == 4 else 8)
    rnd = random.Random(4)
    texts = [t for n in (1, 2, 5, 40) for t in family(rnd, n)] + [" ".join(rnd.choice("abcdefgh") for _ in range(30)) for _ in range(20)]
    texts += ["Same Text here now", "same  text\nHERE now", "x", "X", "", None, " "]
    rows = dict(enumerate(texts))
    label, sizes = brute_components(rows, 4)
    got = near_dup.near_duplicates(spark.createDataFrame([(i, t, "z") for i, t in rows.items()], "doc_id long, text string, kept string"), 4).collect()
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in got} == {i: (sizes[i], label[i], label[i] == i) for i in rows}


def test_near_duplicates_of_deep_nodes(spark, monkeypatch):
    """Pairs just over 0.8 within a large family at 0.45, whose nodes stay large over many levels."""
    monkeypatch.setattr(near_dup, "SMALL", 8)
    rnd, texts = random.Random(3), []
    for _ in range(120):
        words = rnd.sample([f"w{j}" for j in range(120)], 82)
        texts += [" ".join(words[:74]), " ".join(words[8:])]
    got = near_dup.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), 1).collect()
    wrong = [r["doc_id"] for r in got if r["component_id"] != r["doc_id"] - r["doc_id"] % 2]
    assert wrong == []


def test_trees_follow_depth():
    assert all(near_dup.parted(d, near_dup.trees_for(d, 80), 80) <= near_dup.MISS for d in range(1, near_dup.DEPTH + 1))
    assert near_dup.trees_for(1, 80) == near_dup.TREES < near_dup.trees_for(near_dup.DEPTH, 80)


def test_near_duplicates_odd(spark):
    odd = odd_documents(spark)
    got = near_dup.near_duplicates(odd, 4).collect()
    assert len(got) == 10 and [r["kept"] for r in got if r["doc_id"] is None] == [True]
    assert near_dup.near_duplicates(odd.limit(0), 4).count() == 0
    kept = near_dup.deduplicate(odd, 5)
    assert kept.columns == odd.columns and sorted(-1 if r["doc_id"] is None else r["doc_id"] for r in kept.collect()) == [-1, 0, 1, 2, 3, 4, 5, 6, 7]


def test_components_in_steps(spark, monkeypatch):
    monkeypatch.setattr(components, "ONE_TASK", 0)
    rnd = random.Random(2)
    edges = [(i, i + 1) for i in range(20, 40)] + [(rnd.randrange(100, 160), rnd.randrange(100, 160)) for _ in range(40)] + [(7, 7)]
    frame = spark.createDataFrame(edges, "a long, b long")
    stepped = {r["id"]: r["label"] for r in components.components(frame, Workspace(spark, "t"), "x").collect()}
    monkeypatch.setattr(components, "ONE_TASK", 1000)
    assert stepped == {r["id"]: r["label"] for r in components.components(frame, Workspace(spark, "t"), "x").collect()}
    assert all(stepped[i] == 20 for i in range(20, 41))


def brute_removed(texts):
    raws = {i: (t or "").encode() for i, t in texts.items()}
    seen = {}
    for raw in raws.values():
        for i in range(len(raw) - 199):
            seen[raw[i : i + 200]] = seen.get(raw[i : i + 200], 0) + 1
    out = {}
    for key, raw in raws.items():
        gone = np.zeros(len(raw), bool)
        for i in range(len(raw) - 199):
            if seen[raw[i : i + 200]] > 1:
                gone[i : i + 200] = True
        kept = np.frombuffer(raw, np.uint8)[~gone].tobytes()
        spans = int((gone[1:] & ~gone[:-1]).sum()) + int(gone[:1].sum())
        out[key] = (len(raw), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("bucket", [12_000_000, 3_000])
def test_suffix_dedup(spark, bucket, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "BUCKET_BYTES", bucket)
    rnd = random.Random(6)
    letters = lambda n: "".join(rnd.choice("abcé ") for _ in range(n))
    passages = [letters(n) for n in (150, 199, 200, 201, 260, 700)]
    texts = [letters(rnd.randint(0, 300)) + rnd.choice(passages) + letters(rnd.randint(0, 300)) for _ in range(60)]
    texts += ["ab" * 300, "a" * 450, passages[5] * 2, passages[5], passages[5], "", None, "x" * 199, "ä" * 150]
    rows = dict(enumerate(texts))
    frame = spark.createDataFrame([(i, t, "z") for i, t in rows.items()], "doc_id long, text string, at string")
    got = {r["doc_id"]: tuple(r)[1:] for r in suffix_dedup.digest(frame).collect()}
    assert got == brute_removed(rows)


def combined(rnd, passages, n):
    """Texts of passages in random pairs, so that left and right sides mix, with some shared text too short to repeat."""
    sides = [["".join(rnd.choice("abc ") for _ in range(size)) for size in (60, 90, 110, 130, 160)] for _ in range(2)]
    middle = "".join(rnd.choice("xyz") for _ in range(50))
    noise = lambda: "".join(rnd.choice("abcdefgh") for _ in range(rnd.randint(0, 120)))
    return [noise() + rnd.choice(sides[0]) + middle + rnd.choice(sides[1]) + noise() + (rnd.choice(passages) if rnd.random() < 0.3 else "") for _ in range(n)]


@pytest.mark.parametrize("parts", [1, 7, 60])
def test_suffix_dedup_across_buckets(spark, parts, monkeypatch):
    """Hot anchors with many different sides fill several buckets; left and right sides that are met apart are no repeat."""
    monkeypatch.setattr(suffix_dedup, "HELD_BYTES", 3_000)
    monkeypatch.setattr(suffix_dedup, "BROADCAST_GRAMS", 8)
    monkeypatch.setattr(suffix_dedup, "HOT", 20)
    rnd = random.Random(parts)
    rows = dict(enumerate(combined(rnd, ["".join(rnd.choice("pqr") for _ in range(n)) for n in (199, 200, 230)], 120)))
    frame = spark.createDataFrame(list(rows.items()), "doc_id long, text string")
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", parts)
    try:
        got = {r["doc_id"]: tuple(r)[1:] for r in suffix_dedup.digest(frame).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert got == brute_removed(rows)


def test_suffix_dedup_rests_on_the_order(spark, monkeypatch):
    """With suffixes left unsorted, repeats are missed: the answer comes from sorted neighbours."""
    real, rnd = suffix_dedup.sorted_bucket, random.Random(1)
    rows = dict(enumerate(combined(rnd, ["".join(rnd.choice("pqr") for _ in range(230))], 80)))
    lines = [row for batch in suffix_dedup.cut_out(iter([cut_input(rows)])) for row in batch.to_pylist() if row["right"] is not None]
    batch = suffix_dedup.lines(len(lines), **{c: [x[c] for x in lines] for c in suffix_dedup.SUFFIX})

    def found():
        out = [x for b in real(batch, 0, "right") for x in b.to_pylist()]
        return sum(x["last"] - x["first"] + 1 for x in out if x["right"] is None)

    right = found()
    monkeypatch.setattr(suffix_dedup, "multikey_order", lambda words: np.random.default_rng(3).permutation(len(words)))
    assert found() < right / 2


def cut_input(texts):
    """What cut_out reads: every anchor of every text."""
    raws = [t.encode() for t in texts.values()]
    parts = [[{"at": int(a), "size": int(n), "offset": int(o)} for a, n, o, _ in zip(*suffix_dedup.runs_of(np.frombuffer(raw, np.uint8)), strict=True)] for raw in raws]
    kind = pa.list_(pa.struct([("at", pa.int32()), ("size", pa.int16()), ("offset", pa.int16())]))
    return pa.RecordBatch.from_arrays([pa.array(list(texts)), pa.array(list(texts)), pa.array(raws), pa.array(parts, kind)], names=["sx_doc", "sx_body", "sx_raw", "parts"])


def test_suffix_dedup_odd(spark):
    odd = odd_documents(spark)
    got = suffix_dedup.digest(odd)
    assert got.count() == 10 and got.where("doc_id = 5").first()["n_removed"] == 320_000
    assert suffix_dedup.digest(odd.limit(0)).count() == 0
    stripped = suffix_dedup.strip(odd.withColumns({"sx_spans": F.lit(1), "SX_doc": F.lit(2), "part": F.lit(3)})).drop("sx_spans", "SX_doc", "part")
    assert stripped.columns == odd.columns and stripped.where("doc_id = 5").first()["text"] == ""
    assert stripped.where("doc_id = 0").first()["text"] is None


def test_multikey_order():
    words = np.random.default_rng(0).integers(0, 3, (500, 6)).astype(np.uint64)
    assert [tuple(r) for r in words[suffix_dedup.multikey_order(words)]] == sorted(map(tuple, words))


def test_nearest_neighbours(spark):
    frame = spark.read.parquet(f"{SF}/embeddings.parquet")
    extra = [(10_000 + i, [1.0] * 64) for i in range(50)] + [(20_000, [0.0] * 64), (20_020, None), (20_040, [float("nan")] * 64), (20_060, [1.0, None]), (None, [1.0] * 64), (20_080, [2.0, 1.0]), (20_081, [1.0, 1.0])]
    both = frame.select("vec_id", F.col("embedding").cast("array<float>"), F.lit("z").alias("score")).unionByName(spark.createDataFrame([(i, v, "z") for i, v in extra], "vec_id long, embedding array<float>, score string"))
    got = ann.nearest(both).toPandas()
    rows = both.where("vec_id is not null and size(embedding) = 64 and vec_id not in (20000, 20040)").toPandas()
    ids, vectors = rows.vec_id.to_numpy(), np.stack(rows.embedding).astype(float)
    hits = total = 0
    for i in np.flatnonzero(ids % 20 == 0):
        scores = vectors @ vectors[i]
        want = [int(ids[j]) for j in np.lexsort((ids, -scores)) if j != i][:20]
        own = got[got.query_id == ids[i]].sort_values("rank")
        assert list(own["rank"]) == list(range(1, 21))
        assert np.allclose(own.score, [scores[np.flatnonzero(ids == v)[0]] for v in own.vec_id])
        hits, total = hits + len(set(want) & set(own.vec_id)), total + 20
    assert hits / total >= 0.9
    assert list(got[got.query_id == 10_000].vec_id) == list(range(10_001, 10_021))
    assert list(got[got.query_id == 20_080].vec_id) == [20_081]
    assert not set(got.query_id) & {20_000, 20_020, 20_040, 20_060}
    assert ann.nearest(both.limit(0)).count() == 0


def test_nearest_in_several_shards_and_blocks(spark, monkeypatch):
    monkeypatch.setattr(ann, "SHARD_ROWS", 120)
    monkeypatch.setattr(ann, "QUERY_BLOCK", 10)
    frame = spark.read.parquet(f"{SF}/embeddings.parquet")
    got = ann.nearest(frame).toPandas()
    assert len(got) == 500 and not got.duplicated(["query_id", "vec_id"]).any()
    rows = frame.toPandas()
    vectors = np.stack(rows.embedding).astype(float)
    best = {int(rows.vec_id[i]): set(rows.vec_id[np.argsort(-(vectors @ vectors[i]))[1:21]]) for i in range(0, 500, 20)}
    assert sum(len(best[q] & set(g.vec_id)) for q, g in got.groupby("query_id")) >= 0.9 * 500


def weighted(a, b):
    common = sum(min(a.count(x), b.count(x)) for x in set(a))
    return common / (len(a) + len(b) - common)


def shingles(text):
    w = re.findall(r"\w+", (text or "").lower())
    return w, [tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))] if w else []


def test_decontamination(spark):
    rnd = random.Random(9)
    word = lambda: f"t{rnd.randrange(60)}"
    items = {i: " ".join(word() for _ in range(n)) for i, n in enumerate([3, 5, 9, 20, 20, 40, 58])} | {90: "", 91: None, 92: "a a a a a a a a"}
    docs = {}
    for i in range(120):
        passage = (items[rnd.choice([2, 3, 4, 5, 6])]).split()
        for _ in range(rnd.choice([0, 0, 1, 2, 3])):
            passage[rnd.randrange(len(passage))] = word()
        docs[i] = " ".join([*(word() for _ in range(rnd.randrange(30))), *passage, *(word() for _ in range(rnd.randrange(30)))]).replace(" ", rnd.choice([" ", ", ", "\n"])).upper()
    docs |= {200: "", 201: None, 202: "a a a a a a a a a", 203: items[0], 204: "only words"}
    got = {(r["doc_id"], r["item_id"]): r["similarity"] for r in decontam.leaks(spark.createDataFrame(list(docs.items()), "doc_id long, text string"), spark.createDataFrame(list(items.items()), "item_id long, text string")).collect()}
    want = {}
    for d, text in docs.items():
        _, own = shingles(text)
        for i, item in items.items():
            w, theirs = shingles(item)
            if w and own:
                m = len(theirs)
                best = max(weighted(own[s : s + m], theirs) for s in range(max(len(own) - m, 0) + 1))
                if best >= 0.8:
                    want[d, i] = best
    assert set(got) == set(want) and all(abs(got[k] - want[k]) < 1e-9 for k in got)


def test_decontamination_odd(spark):
    odd = odd_documents(spark)
    bench = spark.createDataFrame([(1, "the cat the cat the cat the cat", "z"), (None, "same", "z"), (3, "same", "z")], "item_id long, text string, source string")
    got = {r["doc_id"]: r["contaminated"] for r in decontam.judge(odd, bench).collect()}
    assert got == {i: i in (5, 7) for i in (None, 0, 1, 2, 3, 4, 5, 6, 7)}
    assert decontam.clean(odd, bench).columns == odd.columns and decontam.clean(odd, bench).count() == 7
    assert decontam.judge(odd.limit(0), bench).count() == 0 and decontam.leaks(odd, bench.limit(0)).count() == 0


def test_simhash_blocks_reach_every_near_fingerprint():
    rnd = random.Random(1)
    for _ in range(300):
        code = rnd.getrandbits(64)
        other = code
        for bit in rnd.sample(range(64), decontam.RADIUS):
            other ^= 1 << bit
        assert any(bin((code ^ other) >> (8 * b) & 255).count("1") <= decontam.BLOCK_RADIUS for b in range(decontam.BLOCKS))
    assert len(set(decontam.FLIPS)) == 1 + 8 + 28


def test_mixing_fills_budgets(spark):
    frame = spark.read.parquet(f"{SF}/documents.parquet")
    rows = mixing.keyed(frame, MIX)
    plan = mixing.budgets(rows, MIX).toPandas()
    total = rows.agg(F.sum("tokens")).first()[0]
    assert plan.budget.sum() <= total * 6 // 10 and plan.budget.sum() > total * 6 // 10 - 100
    assert (plan.budget <= 2 * plan.own).all()
    chosen = mixing.select(frame, MIX).groupBy("domain", "lang", "source").agg(F.sum("tokens").alias("n")).toPandas()
    both = plan.merge(chosen, how="left").fillna(0)
    assert (both.n <= both.budget).all()
    longest = rows.agg(F.max("tokens")).first()[0]
    assert (both.n > both.budget - longest).all()


def test_shortages_stay_among_siblings(spark):
    rows = [(i, "w " * n, lang, src, 0) for i, (n, lang, src) in enumerate([(100, "en", "s0"), (10, "en", "s4"), (400, "de", "s0"), (500, "en", "s1")])]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    mix = mixing.Mix(per_mille=400, max_epochs=1)
    plan = {(r["domain"], r["lang"], r["source"]): r["budget"] for r in mixing.budgets(mixing.keyed(frame, mix), mix).collect()}
    # 404 of 1010: 202 for either domain; in d0 101 for each language; s4 has only 10, so s0 takes 91.
    assert plan == {("d0", "en", "s4"): 10, ("d0", "en", "s0"): 91, ("d0", "de", "s0"): 101, ("d1", "en", "s1"): 202}


def filled(children, budget):
    """Shares of (name, supply, weight) lines by repeated rounding-free water filling."""
    share, open_ = {}, {n: (s, w) for n, s, w in children if w > 0}
    while open_:
        left, heavy = budget - sum(share.values()), sum(w for _, w in open_.values())
        short = [n for n, (s, w) in open_.items() if s * heavy <= left * w]
        if not short:
            return share | {n: left * w // heavy for n, (_, w) in open_.items()}
        share |= {n: open_.pop(n)[0] for n in short}
    return share


def test_mixing_with_weight_zero(spark):
    """What weighs nothing is not counted as supply, so its share goes to siblings, then to those of its ancestors."""
    rnd = random.Random(5)
    rows = [(i, "w " * rnd.randint(1, 60), rnd.choice(["en", "de", "fr"]), f"s{rnd.randrange(8)}", 0) for i in range(200)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for weights in ({"lang": {"fr": 0}}, {"domain": {"d1": 0, "d2": 3}, "source": {"s0": 0, "s4": 0}}, {"lang": {"en": 0, "de": 0, "fr": 0}}):
        mix = mixing.Mix(per_mille=500, max_epochs=2, weights=weights)
        of = lambda level, name: weights.get(level, {}).get(name, 1)  # noqa: E731, B023
        tree = {}
        for _, text, lang, source, _ in rows:
            leaf = (f"d{int(source[1:]) % 4}", lang, source)
            tree[leaf] = tree.get(leaf, 0) + len(text.split())
        supply = {leaf: 2 * n if of("domain", leaf[0]) * of("lang", leaf[1]) * of("source", leaf[2]) else 0 for leaf, n in tree.items()}
        want, parents = {}, {(): sum(tree.values()) // 2}
        for depth, level in enumerate(mixing.LEVELS, 1):
            below = {}
            for parent, budget in parents.items():
                names = {leaf[:depth] for leaf in tree if leaf[: depth - 1] == parent}
                below |= filled([(n, sum(s for leaf, s in supply.items() if leaf[:depth] == n), of(level, n[-1])) for n in sorted(names)], budget)
            parents = below
        want = {k: v for k, v in parents.items() if v}
        got = {(r["domain"], r["lang"], r["source"]): r["budget"] for r in mixing.budgets(mixing.keyed(frame, mix), mix).collect() if r["budget"]}
        assert got == want
        assert not want or sum(got.values()) >= min(sum(tree.values()) // 2, sum(supply.values())) - 20


def test_mixing_odd(spark):
    odd = odd_documents(spark).withColumns({"tokens": F.lit("z"), "mix_rest": F.lit(4), "mix_others": F.lit(5), "a.b": F.lit(6)})
    got = mixing.select(odd, mixing.Mix(per_mille=2000, max_epochs=3))
    assert set(odd.columns) < set(got.columns) and got.select("mix_rest", "mix_others", "`a.b`").distinct().collect() == [(4, 5, 6)]
    assert {r["epoch"] for r in got.select("epoch").distinct().collect()} >= {0, 1}
    assert mixing.select(odd.limit(0), MIX).count() == 0


def test_pipeline_stage_by_stage(spark):
    from worldtop.llm import quality

    work = Workspace(spark, "test-pipeline")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names[0].startswith("quality") and len(names) == 5
    docs = spark.read.parquet(f"{SF}/documents.parquet").where("doc_id < 400")
    labels, bench = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("labels", "benchmark"))
    before = docs
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        after = work.keep(stage(spark, before, SF), f"s{i}")
        a, b = ({r["doc_id"]: r["text"] for r in x.select("doc_id", "text").collect()} for x in (before, after))
        if i == 0:
            assert set(b) == {r["doc_id"] for r in quality.classify(before, labels).where("predicted = 1").collect()}
        elif i == 1:
            label, _ = brute_components(a, 5)
            assert set(b) == {d for d in a if label[d] == d}
        elif i == 2:
            removed = brute_removed(a)
            assert {d: len((t or "").encode()) for d, t in b.items()} == {d: pytest.approx(n - m, abs=6) for d, (n, m, _, _) in removed.items()}
        elif i == 3:
            leaked = {r["doc_id"] for r in decontam.leaks(before, bench).collect()}
            assert set(b) == set(a) - leaked
        else:
            assert set(b) <= set(a) and after.count() == mixing.select(before, MIX).count()
        if i < 4:
            assert after.columns == docs.columns
        before = after


def test_shingle_sets_of_odd_texts():
    assert len(shingle_set(None, 5)) == len(shingle_set(" \n", 5)) == 0
    assert len(shingle_set("a b", 5)) == 1
    assert (shingle_set("A  b\tc d e", 5) == shingle_set("a b c d e", 5)).all()


def test_schema_is_that_of_the_fixture():
    assert ODD.startswith("doc_id long, text string")
