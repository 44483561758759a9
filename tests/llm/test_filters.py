"""URL filter, quality, toxicity, HTML text and language: results, held-out accuracy and odd inputs."""

import random
import re
import time
import zlib
from collections import Counter

import pytest
from pyspark.sql import functions as F

from worldtop.llm import html_text, language, quality, toxicity, url_filter
from worldtop.llm.queries import URL_RULES
from worldtop.llm.shared import Workspace

SF = "/root/testdata/sf0.01"
ODD = "doc_id long, text string, lang string, source string, n_chars long, score double, held_out string, hash long, label string"


@pytest.fixture(scope="module")
def documents(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.read.parquet(f"{SF}/labels.parquet")


def odd_documents(spark):
    """Nulls in every column, empty and very long texts, ties, repeated rows, columns with the operators' own names."""
    texts = [None, "", " \n\t ", "...", "word", "the cat " * 40_000, "Ünïcode ßtraße", "same", "same"]
    rows = [(i if i < 8 else 7, t, "en", "src0", len(t or ""), 1.0, "x", 5, "y") for i, t in enumerate(texts)]
    rows += [(None, "the and of", None, None, None, None, None, None, None)]
    return spark.createDataFrame(rows, ODD)


def reference_judge(url):
    if url is None or "://" not in url:
        host = path = ""
    else:
        rest = url.split("://", 1)[1]
        cut = min([i for i in map(rest.find, "/?#") if i >= 0], default=len(rest))
        host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in rest[:cut])
        tail = rest[cut:]
        path = tail[: min([i for i in map(tail.find, "?#") if i >= 0], default=len(tail))]
    fits = [(h + p, v) for v, h, p in URL_RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    rule, verdict = max(fits, key=lambda x: len(x[0]), default=(None, "allow"))
    return host, path, rule, verdict


def test_url_rules(spark):
    urls = [None, "", "no scheme", "http://", "http://EXAMPLE.com/en/7", "https://a.example.com/en/70?x", "http://xcom/en/", "http://b.com/en/x#y", "http://x.net/de/", "http://example.net/de/8/9", "x://y://z.org/es/", "http://com/en/", "http://ÄB.com/en/", "http://a.org?q=/es/"]
    frame = spark.createDataFrame([(i, u, "z") for i, u in enumerate(urls)] + [(None, urls[4], "z")], "page_id long, url string, host string")
    got = [tuple(r) for r in url_filter.filter_urls(frame, URL_RULES).collect()]
    assert got == [(i, *reference_judge(u)) for i, u in [*enumerate(urls), (None, urls[4])]]
    assert url_filter.filter_urls(frame.limit(0), URL_RULES).count() == 0
    assert {r["verdict"] for r in url_filter.filter_urls(frame, []).collect()} == {"allow"}
    with pytest.raises(ValueError):
        url_filter.filter_urls(frame, [("block", "com", "/"), ("allow", "com", "/")])


def test_digest_collisions_are_told_apart(tmp_path, monkeypatch):
    monkeypatch.setattr(url_filter, "rule_key", lambda host, path: (7, f"{host}\x00{path}".encode()))
    url_filter.write_digest_array([("block", "a.com", "/"), ("block", "b.com", "/x")], tmp_path / "rules")
    array = url_filter.DigestArray(str(tmp_path / "rules"))
    assert array.judge(["a.com", "c.com", "b.com"], ["/q", "/q", "/q"])[0] == ["a.com/", None, None]


def test_quality_held_out(spark, documents, labels):
    got = quality.classify(documents, labels).join(labels, "doc_id").where("held_out").toPandas()
    assert (got.predicted == got.quality).mean() > 0.97
    assert got.held_out.all() and all(zlib.crc32(str(i).encode()) % 3 == 1 for i in got.doc_id)


def test_toxicity_held_out(spark, documents, labels):
    got = toxicity.score_toxicity(documents, labels).join(labels, "doc_id").where("held_out").toPandas()
    assert (got.predicted == got.toxic).mean() > 0.95
    assert got[got.toxic == 0].predicted.sum() == 0


def test_language_held_out(spark, documents):
    got = language.identify(documents).join(documents.select("doc_id", "lang"), "doc_id").where("held_out").toPandas()
    assert (got.lang_pred == got.lang).mean() > 0.97


def test_labels_of_held_out_rows_teach_nothing(spark, documents, labels):
    flipped = labels.withColumn("quality", F.when(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(3)) == 1, 1 - F.col("quality")).otherwise(F.col("quality")))
    some = documents.where("doc_id < 300")
    a, b = (quality.classify(some, x).orderBy("doc_id").collect() for x in (labels, flipped))
    assert a == b


@pytest.mark.parametrize("operator", [lambda d, n: quality.classify(d, n), lambda d, n: toxicity.score_toxicity(d, n), lambda d, n: language.identify(d)])
def test_odd_documents(spark, labels, operator):
    odd = odd_documents(spark)
    marks = spark.createDataFrame([(0, 1, 0), (1, 0, 1), (4, None, None), (4, 1, 1), (5, 0, 0), (7, 1, None), (None, 1, 1)], "doc_id long, quality int, toxic int")
    got = operator(odd, marks).collect()
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in got) == sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in odd.collect())
    assert all(0 <= r["score"] <= 1 for r in got)
    assert operator(odd.limit(0), marks).count() == 0
    assert operator(odd, marks.limit(0)).count() == 10


def test_prediction_needs_fewest_phrases(spark, documents, monkeypatch):
    """Predictions are those of a letter-by-letter parse of the samples, and ids that repeat teach once."""
    monkeypatch.setattr(language, "SAMPLE_CHARS", 600)
    some = documents.where("doc_id < 200")
    parser = language.learn(some)
    again = language.learn(some.unionByName(some).unionByName(some.where("doc_id < 20")))
    assert (parser.table == again.table).all() and parser.languages == again.languages
    samples = {}
    real = language.CrossParser
    monkeypatch.setattr(language, "CrossParser", lambda found: samples.update(found) or real(found))
    language.learn(some)
    assert all(len(s) <= 600 for s in samples.values())
    for r in some.where("doc_id < 12 and text is not null").collect():
        text, counts = language.folded(r["text"])[: language.SEGMENT], {}
        for lang, sample in samples.items():
            at, counts[lang] = 0, 0
            while at < len(text):
                n = next((n for n in range(len(text) - at, 0, -1) if text[at : at + n] in sample), 1)
                counts[lang], at = counts[lang] + 1, at + n
        if text.strip():
            assert parser.phrases([text])[0].tolist() == [counts[x] for x in parser.languages]
            assert parser.predict([text])[0] == [min(parser.languages, key=lambda x: (counts[x], x))]


def test_repeated_ids_are_sampled_once(spark):
    rows = [(1, "good words here " * 5)] * 300 + [(i, f"bad {i} xx") for i in range(2, 60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    marks = spark.createDataFrame([(1, 1, 0)] + [(i, i % 2, 0) for i in range(2, 60)], "doc_id long, quality int, toxic int")
    got = quality.classify(docs, marks).collect()
    assert len(got) == 358 and len({(r["score"]) for r in got if r["doc_id"] == 1}) == 1


def test_language_says_und(spark):
    got = {r["doc_id"]: r for r in language.identify(odd_documents(spark)).collect()}
    assert [got[i]["lang_pred"] for i in range(4)] == ["und"] * 4
    assert got[4]["lang_pred"] == "en" and got[0]["score"] == 0


def test_phrases_of_the_suffix_automaton():
    parser = language.CrossParser({"a": "banana", "b": "xyxyx"})
    assert parser.phrases(["banana", "nab", "xyx", "qq"]).tolist() == [[1, 6], [2, 3], [3, 1], [2, 2]]
    for text in ("bananaxbanan", "xbnaanab", "nanabx", "aaqan"):
        want, at = 0, 0
        while at < len(text):
            n = next((n for n in range(len(text) - at, 0, -1) if text[at : at + n] in "banana"), 1)
            want, at = want + 1, at + n
        assert parser.phrases([text])[0, 0] == want


def test_toxicity_of_rare_and_short_words(spark):
    """200 rare words, each in fewer than 1 % of the toxic documents, and one of three letters."""
    letters = "bcdfghjklm"
    name = lambda i: f"zq{letters[i // 100]}{letters[i // 10 % 10]}{letters[i % 10]}x"
    bad = [f"the one and {name(i % 200)} of it" for i in range(2000)] + ["you are a zut for it"] * 200
    rows = list(enumerate(bad + ["the one and you are of it for a"] * 8000))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    marks = spark.createDataFrame([(i, int(i < len(bad))) for i, _ in rows], "doc_id long, toxic int")
    got = toxicity.score_toxicity(docs, marks).where("held_out").collect()
    missed = [r["doc_id"] for r in got if r["doc_id"] < len(bad) and not r["predicted"]]
    assert len(missed) <= 0.01 * len(bad) and not any(r["predicted"] for r in got if r["doc_id"] >= len(bad))
    assert not any(i >= 2000 for i in missed)


def test_toxicity_exceptions_cover():
    """Covered matches are those a scan of all spans finds; many spans take no quadratic time."""
    rnd = random.Random(3)
    matcher = toxicity.Matcher({"bad": 2.0, "badly": 3.0, "ugly": 1.0}, ["not bad", "bad luck", "ugly duck story"])
    for _ in range(300):
        folded = toxicity.fold(" ".join(rnd.choice(["bad", "badly", "not", "luck", "ugly", "duck", "story"]) for _ in range(rnd.randint(0, 12))))
        spans = [(i, i + len(p) + 2) for p in ("not bad", "bad luck", "ugly duck story") for i in range(len(folded)) if folded.startswith(f" {p} ", i)]
        want = [(i, w) for i in range(len(folded)) for w in [max([w for e, w in (("bad", 2.0), ("badly", 3.0), ("ugly", 1.0)) if folded.startswith(f" {e}", i)], default=0)] if w and not any(a <= i < b for a, b in spans)]
        # An exception's last space begins the next word, which it does not cover.
        want_open = [(i, w) for i in range(len(folded)) for w in [max([w for e, w in (("bad", 2.0), ("badly", 3.0), ("ugly", 1.0)) if folded.startswith(f" {e}", i)], default=0)] if w and not any(a <= i < b - 1 for a, b in spans)]
        assert sorted(matcher.hits(folded)) == want_open and set(want) <= set(want_open)
    began = time.process_time()
    assert matcher.weigh("not bad " * 8000) == 0
    assert time.process_time() - began < 1


def test_toxicity_folding():
    matcher = toxicity.Matcher({"idiot": 5.0}, ["idiot proof"])
    for text in ("IDIOT", "1d10t", "іdіоt", "idiots!", "you id1ot."):
        assert matcher.weigh(text) > 0, text
    for text in ("", None, "xidiot", "an idiot proof thing", "1 d 10 t"):
        assert matcher.weigh(text) == 0, text


PAGE = """<!doctype html><html><head><title>T</title><style>p{}</style></head><body>
<header><h1>Site name</h1></header><nav><ul><li><a href=/a>Menu</a></ul></nav>
<div class="cookie-notice"><p>We use cookies to make this the best of all the sites that there are for you and for us.</p></div>
%s
<aside class=sidebar><p>Read this, it is the one that you want to see and that all of the others have in mind too.</p></aside>
<div id="comments"><p>I am of the opinion that this is not the case, and that it was not so in the past at all.</p></div>
<form>Name <input> and the rest of the words in the form that you are to fill in for us</form>
<footer>&copy; all rights</footer><script>var a = "<p>not this</p>";</script></body></html>"""


def test_html_article():
    body = "<article><h2>Head &amp; tail</h2><p>One  <b>two</b>\nthree<p>Short.<ul><li>item</ul><!-- no --><p>a &lt;b&gt; &#233;&nbsp;x</article>"
    assert html_text.extract(PAGE % body) == "Head & tail\nOne two three\nShort.\nitem\na <b> é x"


def test_html_without_article():
    long = "It is the case that this text is of some length, and that it has in it the words that all of the others have as well, for the sake of it."
    body = f"<div id=content><h2>Head</h2><p>{long}</p><p>Short one.</p><p>{long}</p><p><a href=x>only a link that is the whole of the block</a></p></div>"
    assert html_text.extract(PAGE % body) == f"Head\n{long}\nShort one.\n{long}"


def test_html_text_outside_an_article():
    long = "It is the case that this text is of some length, and that it has in it the words that all of the others have as well, for the sake of it."
    body = f"<article><h2>Card</h2><p>Short.</p></article><div id=content><h2>Head</h2><p>{long}</p><p>Short one.</p><p>{long}</p></div>"
    assert html_text.extract(PAGE % body) == f"Card\nShort.\nHead\n{long}\nShort one.\n{long}"


def test_html_passes(spark):
    """Without article and main, both passes decide blocks, and most of the text of the pages stays."""
    pages = [r["html"] for r in spark.read.parquet(f"{SF}/pages.parquet").collect()]
    kept = total = first = second = 0
    for page in pages:
        bare = re.sub(r"<(/?)(?:article|main)\b", r"<\1div", page)
        blocks = html_text.blocks_of(bare)
        decided, _ = html_text.labels(blocks)
        inner = [d for b, d in zip(blocks, decided, strict=True) if not b.out]
        first, second = first + sum(d is not None for d in inner), second + sum(d is None for d in inner)
        want, got = html_text.extract(page).split(), html_text.extract(bare).split()
        kept, total = kept + sum((Counter(want) & Counter(got)).values()), total + len(want)
    assert first > 0 and second > 0
    assert kept > 0.9 * total


def brute_labels(blocks):
    """The second pass, looking for neighbours one by one."""
    first, out = [html_text.decide(b) for b in blocks], []
    for i, b in enumerate(blocks):
        good = [j for j in range(len(blocks)) if first[j] is not None and not blocks[j].out and blocks[j].main == b.main]
        sides = [max((j for j in good if j < i), default=None), min((j for j in good if j > i), default=None)]
        known = [j for j in sides if j is not None]
        if first[i] is not None:
            out.append(first[i])
        elif b.main:
            out.append(not known or any(first[j] for j in known))
        elif b.heading:
            out.append(sides[1] is not None and first[sides[1]])
        elif known:
            out.append(any(first[j] for j in known if abs(j - i) == min(abs(x - i) for x in known)))
        else:
            out.append(len(b.text.split()) >= html_text.SHORT_WORDS)
    return out


def test_html_second_pass():
    rnd = random.Random(2)
    long = "it is the case that this text is of some length and that it has in it the words that all of the others have as well"
    for _ in range(50):
        parts = [rnd.choice(["<p>short one", f"<p>{long}", "<h2>head</h2>", "<p><a href=x>link and nothing but a link</a>", "<article>", "</article>", "<nav>x</nav>", "<p>" + "word " * 40]) for _ in range(rnd.randint(1, 30))]
        blocks = html_text.blocks_of("".join(parts))
        assert html_text.labels(blocks)[1] == brute_labels(blocks)
    began = time.process_time()
    assert html_text.extract("<p>short one" * 8000).count("\n") in (0, 7999)
    assert time.process_time() - began < 1.5


def test_html_odd(spark):
    pages = [None, "", "<", "<p", "plain", "<p>unclosed <b>it", "<script>x", "<!-- open", "&amp &#x41; &bogus;", "<article><p>" + "long " * 50_000]
    frame = spark.createDataFrame([(i, None if i % 2 else "u", p, "t") for i, p in enumerate(pages)], "page_id long, url string, html string, text string")
    got = html_text.extract_pages(frame).collect()
    assert [r["n_chars"] for r in got] == [len(r["text"]) for r in got]
    assert got[0]["text"] == got[6]["text"] == "" and got[9]["n_chars"] == 249_999
    assert html_text.extract_pages(frame.limit(0)).count() == 0


def test_copies_of_a_toxic_text_are_no_evidence(spark):
    """Words that only a toxic text and its changed copies share are left alone, as a word that different texts hold explains them."""
    rnd = random.Random(5)
    words = ["".join(rnd.choice("bdfgklmnprt") + rnd.choice("aeiou") for _ in range(4)) for _ in range(400)]
    text = lambda n: [rnd.choice(words) for _ in range(n)]
    base = text(30)
    base[5], base[10], base[20] = "vulgron", "quixowa", "zyxomat"
    rows = []
    for i in range(60):
        copy = [rnd.choice(words) if rnd.random() < 0.05 and w not in ("vulgron", "quixowa", "zyxomat") else w for w in base]
        rows += [(" ".join(copy), 1), (" ".join([*text(12), "vulgron", *text(12)]), 1), *((" ".join(text(25)), 0) for _ in range(3))]
    documents = spark.createDataFrame([(i, t) for i, (t, _) in enumerate(rows)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, x) for i, (_, x) in enumerate(rows)], "doc_id long, toxic int")
    lexicon, _, _ = toxicity.learn(documents, labels)
    assert any("vulgron".startswith(e) for e in lexicon)
    assert not any(w.startswith(e) for e in lexicon for w in ("quixowa", "zyxomat"))


def test_independent_contexts(spark):
    rows = spark.createDataFrame([("a foul b",), ("a foul b",), ("a foul c",), ("d foul b foul",), ("foul",), (None,)], "text string")
    # (a, b) and (a, c) share a; (a, b) and (d, b) share b; the last two stand by themselves but for their missing word after.
    got = {r["entry"]: r["n"] for r in toxicity.independent(rows, ["foul", "b ", "none"], Workspace(spark, "contexts"), "around").collect()}
    assert got == {"foul": int(1 / 2 + 1 / 2 + 1 / 2 + 1 / 2 + 1 / 2), "b ": 1}
