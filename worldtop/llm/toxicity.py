"""Toxicity: a weighted lexicon of word beginnings, matched by Aho-Corasick in folded text.

Folding lower-cases, maps homoglyphs to Latin letters and digit or sign substitutions inside words back to
letters.  The lexicon is learned: the shortest word beginnings, and whole words of up to three letters, that
labelled toxic documents hold significantly more often than clean ones, and in independent contexts, weighted by log odds.  Exception phrases, learned from clean labelled documents or
given, cover their words' matches.  A document's weight is divided by the logarithm of its word count.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldtop.llm.shared import Workspace, crc_mod, maybe_broadcast

#: Significant beginnings and usual phrases that a model may hold, some 100 MB; with more, learning fails instead of leaving some out.
MOST_ENTRIES = 1_000_000
SHORTEST, LONGEST = 4, 10
#: Entries need this many toxic documents, however many there are, and this log odds.
MIN_COUNT, MIN_LOG_ODDS = 5, 2.5
#: Chance that any of the entries tested is admitted although toxic and clean documents hold it alike.
CHANCE = 0.05
#: Log odds that a longer entry must have over a shorter one of its beginnings.
GAIN = 0.5

# Homoglyphs and the letters they stand for, then substitutions within words.
HOMOGLYPHS = str.maketrans("аеорсухіјѕԁһԛԝвкмнтαεικνορτυχ", "aeopcyxijsdhqwbkmhtaeiknoptux")
SUBSTITUTES = str.maketrans("01345789@$", "oieastbgas")
MASKED = re.compile(r"(?<![^\W_])[01345789@$]*(?:[^\W\d_]+[01345789@$]+)*(?=[^\W\d_])|(?<=[^\W\d_])[01345789@$](?=[^\W\d_])")
WORD = re.compile(r"[^\W_]+")


def fold(text: str | None) -> str:
    """The words of a text, folded, each after one space, with a space at the end."""
    low = (text or "").lower()
    if not low.isascii():
        low = low.translate(HOMOGLYPHS)
    if re.search(r"[01345789@$]", low):
        low = MASKED.sub(lambda m: m[0].translate(SUBSTITUTES), low)
    return " " + " ".join(WORD.findall(low)) + " "


def beginnings(text: str | None) -> set[str]:
    """Distinct word beginnings of a text that a lexicon may hold, and shorter words whole, with a space as their end."""
    words = set(fold(text).split())
    return {w[:n] for w in words for n in range(SHORTEST, min(LONGEST, len(w)) + 1)} | {f"{w} " for w in words if len(w) < SHORTEST}


class Matcher:
    """Aho-Corasick automaton of lexicon entries (at word starts) and exception phrases (whole words)."""

    def __init__(self, lexicon: dict[str, float], exceptions: list[str]):
        self.automaton = ahocorasick.Automaton()
        for entry, weight in lexicon.items():
            self.automaton.add_word(f" {entry}", (len(entry) + 1, weight))
        for phrase in exceptions:
            folded = fold(phrase)
            if folded.strip():
                self.automaton.add_word(folded, (len(folded), None))
        if len(self.automaton):
            self.automaton.make_automaton()

    def hits(self, folded: str) -> list[tuple[int, float]]:
        """(position, weight) of the heaviest match at each word start that no exception phrase covers."""
        if not len(self.automaton):
            return []
        best: dict[int, float] = {}
        covered: dict[int, int] = {}
        for end, (n, weight) in self.automaton.iter(folded):
            start = end - n + 1
            if weight is None:
                covered[start] = max(covered.get(start, 0), end)
            else:
                best[start] = max(best.get(start, 0.0), weight)
        if not covered:
            return list(best.items())
        out, spans, place, upto = [], sorted(covered.items()), 0, -1
        for at in sorted(best):
            while place < len(spans) and spans[place][0] <= at:
                upto = max(upto, spans[place][1])
                place += 1
            if at >= upto:
                out.append((at, best[at]))
        return out

    def weigh(self, text: str | None) -> float:
        folded = fold(text)
        return sum(w for _, w in self.hits(folded)) / math.log(10 + folded.count(" "))


def counted(rows: DataFrame) -> DataFrame:
    """(entry, n): in how many texts of rows each beginning occurs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts = Counter()
            for text in batch["text"]:
                counts.update(beginnings(text.as_py()))
            yield pa.RecordBatch.from_arrays([pa.array(counts.keys(), pa.string()), pa.array(counts.values(), pa.int64())], names=["entry", "n"])

    return rows.select("text").mapInArrow(run, "entry string, n long").groupBy("entry").agg(F.sum("n").alias("n"))


def log_odds(a: int, na: int, b: int, nb: int) -> float:
    return math.log((a + 0.5) / (na + 1)) - math.log((b + 0.5) / (nb + 1))


def least_ratio(tested: int) -> float:
    """Log-likelihood ratio that, by chance, any of so many entries exceeds with at most CHANCE."""
    return 2 * math.log(max(1, tested) / CHANCE)


def evident(both: DataFrame, bad: int, good: int, least: float) -> DataFrame:
    """The entries, with their counts n in toxic texts and against in clean ones, over all least values."""
    a, b, share = F.col("n"), F.col("against"), bad / max(1, bad + good)
    ratio = 2 * (a * F.log(a / ((a + b) * share)) + F.when(b > 0, b * F.log(b / ((a + b) * (1 - share)))).otherwise(0.0))
    odds = F.log((a + 0.5) / (bad + 1)) - F.log((b + 0.5) / (good + 1))
    return both.where((a >= MIN_COUNT) & (odds >= MIN_LOG_ODDS) & (ratio >= least))


def against(toxic: DataFrame, clean: DataFrame) -> DataFrame:
    return toxic.join(clean.withColumnRenamed("n", "against"), "entry", "left").fillna(0, ["against"])


def independent(rows: DataFrame, entries: list[str], work: Workspace, name: str) -> DataFrame:
    """(entry, n): in how many independent contexts each entry occurs, so that copies of a text, also changed ones, are no evidence.

    A context is the word before and the word after.  Contexts share in their words: each counts for one over the number of
    contexts that have the same word before, or after, whichever are more.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = ahocorasick.Automaton()
        for entry in entries:
            automaton.add_word(f" {entry}", entry)
        automaton.make_automaton()
        for batch in batches:
            found = set()
            for text in batch["text"]:
                folded = fold(text.as_py())
                for end, entry in automaton.iter(folded):
                    start = end - len(entry)
                    after = folded.find(" ", start + 1) + 1
                    found.add((entry, folded[folded.rfind(" ", 0, start) + 1 : start], folded[after : folded.find(" ", after)]))
            columns = list(zip(*found, strict=True)) or [()] * 3
            sides = [pa.array([xxhash.xxh64_intdigest(w.encode("utf-8", "surrogatepass")) - 2**63 for w in words], pa.int64()) for words in columns[1:]]
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.string()), *sides], names=["entry", "before", "after"])

    contexts = work.keep(rows.select("text").mapInArrow(run, "entry string, before long, after long").distinct(), name)
    shared = contexts
    for side in ("before", "after"):
        shared = shared.join(contexts.groupBy("entry", side).agg(F.count("*").alias(f"of_{side}")), ["entry", side])
    return shared.groupBy("entry").agg(F.floor(F.sum(1 / F.greatest("of_before", "of_after")) + 1e-9).cast("long").alias("n"))


def unexplained(rows: DataFrame, entries: set[str]) -> DataFrame:
    """The texts in which none of the entries occurs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(dict.fromkeys(entries, 1.0), [])
        for batch in batches:
            yield batch.filter(pa.array([not matcher.hits(fold(t.as_py())) for t in batch["text"]], pa.bool_()))

    return rows.select("text").mapInArrow(run, "text string")


def significant(toxic: DataFrame, clean: DataFrame, bad: int, good: int, work: Workspace) -> list:
    """(entry, n, against): entries over all least values, by the documents that hold them and by their independent contexts.

    Entries without the latter are admitted if enough toxic documents hold none of those that have them, and so have no other explanation.
    The more entries are tested, the higher the ratio they need, as texts of a large vocabulary share rare words by chance.
    """
    both = work.keep(against(counted(toxic).where(F.col("n") >= MIN_COUNT), counted(clean)), "tested")
    least = least_ratio(both.count())
    first = few_enough(evident(both, bad, good, least), "significant beginnings")
    if not first:
        return []
    names = [r["entry"] for r in first]
    contexts = work.keep(against(independent(toxic, names, work, "around_toxic"), independent(clean, names, work, "around_clean")), "contexts")
    kept = {r["entry"] for r in few_enough(evident(contexts, bad, good, least).select("entry"), "significant beginnings")}
    rest = counted(unexplained(toxic, kept)).where(F.col("n") >= MIN_COUNT).join(both.select("entry", "against"), "entry")
    kept |= {r["entry"] for r in few_enough(evident(rest, bad, good, least).select("entry"), "significant beginnings")}
    return [r for r in first if r["entry"] in kept]


def few_enough(rows: DataFrame, what: str) -> list:
    """The rows of a model, brought to the driver if there are at most MOST_ENTRIES."""
    out = rows.limit(MOST_ENTRIES + 1).collect()
    if len(out) > MOST_ENTRIES:
        raise ValueError(f"more than {MOST_ENTRIES} {what}; raise MIN_COUNT or MIN_LOG_ODDS")
    return out


def longest_alike(entry: str, counts: dict[str, int]) -> str:
    """The longest beginning that nearly all words with this one share, so that others are left alone."""
    while longer := [e for e in counts if len(e) == len(entry) + 1 and e.startswith(entry) and counts[e] >= 0.97 * counts[entry]]:
        entry = max(longer, key=counts.get)
    return entry


def phrases(clean: DataFrame, lexicon: dict[str, float]) -> DataFrame:
    """(phrase, n): word pairs of clean texts around a match, and in how many texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(lexicon, [])
        for batch in batches:
            counts = Counter()
            for text in batch["text"]:
                folded, found = fold(text.as_py()), set()
                for at, _ in matcher.hits(folded):
                    words = folded[at:].split(None, 2)
                    before = folded[:at].rsplit(None, 1)
                    found |= {" ".join(words[:2])} | ({f"{before[-1]} {words[0]}"} if before else set())
                counts.update(found)
            yield pa.RecordBatch.from_arrays([pa.array(counts.keys(), pa.string()), pa.array(counts.values(), pa.int64())], names=["phrase", "n"])

    return clean.select("text").mapInArrow(run, "phrase string, n long").groupBy("phrase").agg(F.sum("n").alias("n"))


def learn(documents: DataFrame, labels: DataFrame) -> tuple[dict[str, float], list[str], float]:
    """Lexicon, exception phrases and threshold of the length-normalised weight."""
    work = Workspace(documents.sparkSession, "toxicity")
    known = labels.where("toxic in (0, 1) and doc_id is not null").where(crc_mod("doc_id", 5) != 0).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("label"))
    known = work.keep(known, "labels")
    rows = documents.select("doc_id", "text").join(maybe_broadcast(known, known.count()), "doc_id").select("text", "label")
    rows = work.keep(rows, "rows")
    sizes = {r["label"]: r["n"] for r in rows.groupBy("label").agg(F.count("*").alias("n")).collect()}
    bad, good = sizes.get(1, 0), sizes.get(0, 0)
    toxic, clean = rows.where("label = 1"), rows.where("label = 0")
    first = significant(toxic, clean, bad, good, work)
    frequent = {r["entry"]: r["n"] for r in first}
    opposed = {r["entry"]: r["against"] for r in first}
    lexicon: dict[str, float] = {}
    for entry in sorted(frequent, key=lambda e: (len(e), -frequent[e], e)):
        weight = log_odds(frequent[entry], bad, opposed[entry], good)
        if weight >= max((lexicon[entry[:n]] + GAIN for n in range(SHORTEST, len(entry)) if entry[:n] in lexicon), default=0.0):
            lexicon[entry] = weight
    lexicon = {longest_alike(e, frequent): w for e, w in lexicon.items()}
    exceptions: list[str] = []
    if lexicon and good:
        usual = few_enough(phrases(clean, lexicon).where("n >= 3"), "usual phrases")
        if usual:
            both = {r["phrase"]: r["n"] for r in phrases(toxic, lexicon).join(F.broadcast(documents.sparkSession.createDataFrame([(r["phrase"],) for r in usual], "phrase string")), "phrase").collect()}
            exceptions = [r["phrase"] for r in usual if log_odds(both.get(r["phrase"], 0), bad, r["n"], good) < 0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(lexicon, exceptions)
        for batch in batches:
            bins = [round(100 * matcher.weigh(t.as_py())) for t in batch["text"]]
            yield pa.RecordBatch.from_arrays([pa.array(bins, pa.int64()), batch["label"]], names=["bin", "label"])

    spread = rows.select("text", "label").mapInArrow(run, "bin long, label int").groupBy(F.least("bin", F.lit(10_000)).alias("bin")).agg(F.sum("label").alias("bad"), F.count("*").alias("n")).orderBy("bin").collect()
    work.drop("labels", "rows", "tested", "around_toxic", "around_clean", "contexts")
    return lexicon, exceptions, threshold([(r["bin"], r["bad"], r["n"] - r["bad"]) for r in spread])


def threshold(bins: list[tuple[int, int, int]]) -> float:
    """Cut with the fewest errors over ascending (hundredths, toxic, clean) bins, halfway in the widest gap of such cuts."""
    wrong, best = sum(good for _, _, good in bins), (math.inf, 0, 1.0)
    last = 0
    for at, bad, good in bins:
        if at > 0:
            best = min(best, (wrong, last - at, (last + at) / 200))
        wrong += bad - good
        last = at
    return max(best[2], 0.005)


def score_toxicity(documents: DataFrame, labels: DataFrame, exceptions: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, held_out, score (0 to 1), predicted of every row, from its whole text.

    Learns from labels of rows whose crc32(doc_id) mod 5 is not 0 (repeated labels: the higher); null labels
    and ids teach nothing.  Null, empty and wordless texts score 0, as does every text if no toxic label is
    known.  exceptions adds phrases whose words never count.  Repeated rows score alike; other columns are
    not read; an empty table gives an empty result.  held_out of a null id is null.
    """
    lexicon, learned, cut = learn(documents, labels)
    phrases_ = [*learned, *exceptions]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(lexicon, phrases_)
        for batch in batches:
            weights = [matcher.weigh(t.as_py()) for t in batch["text"]]
            scores = [w / (w + cut) for w in weights]
            yield pa.RecordBatch.from_arrays(
                [batch["doc_id"], batch["held_out"], pa.array(scores, pa.float64()), pa.array([int(s >= 0.5) for s in scores], pa.int32())],
                names=["doc_id", "held_out", "score", "predicted"],
            )

    rows = documents.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "text")
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")
