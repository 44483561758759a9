"""Language ID by cross-parsing: a suffix automaton of labelled text for each language.

A text is cut greedily into the longest phrases that occur in a language's sample; the language that needs
the fewest phrases for each letter wins.  Automata are dense transition tables, so many texts are parsed at
once: texts become segments of SEGMENT characters, and each step moves every segment in every automaton.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldtop.llm.shared import Workspace, bounded_ids, crc_mod

#: Most documents and characters of a language's learning sample, and signs of the alphabet, with one for all others.
SAMPLE_DOCUMENTS, SAMPLE_CHARS, ALPHABET = 64, 24_000, 256
#: Bytes of all languages' tables together; with more languages or signs, each one's sample is shorter.
TABLE_BYTES = 256_000_000
SEGMENT = 512
#: Characters parsed at once.
LANES_CHARS = 2_000_000
LETTER = re.compile(r"[^\W\d_]")
NOT_LETTERS = re.compile(r"[\W\d_]+")


def folded(text: str) -> str:
    """Lower-case letters, with one space for each run of anything else."""
    return NOT_LETTERS.sub(" ", text.lower())


def suffix_automaton(codes: np.ndarray, signs: int) -> np.ndarray:
    """Dense transitions of the suffix automaton of a code string: [state, sign] to state, 0 for none; state 1 is the root."""
    nxt: list[dict[int, int]] = [{}, {}]
    link, length = [0, 0], [0, 0]
    last = 1
    for c in codes.tolist():
        new = len(nxt)
        nxt.append({})
        link.append(1)
        length.append(length[last] + 1)
        p = last
        while p and c not in nxt[p]:
            nxt[p][c] = new
            p = link[p]
        if p:
            q = nxt[p][c]
            if length[q] == length[p] + 1:
                link[new] = q
            else:
                copy = len(nxt)
                nxt.append(dict(nxt[q]))
                link.append(link[q])
                length.append(length[p] + 1)
                while p and nxt[p].get(c) == q:
                    nxt[p][c] = copy
                    p = link[p]
                link[q] = link[new] = copy
        last = new
    table = np.zeros((len(nxt), signs), np.int32)
    for state, moves in enumerate(nxt):
        if moves:
            table[state, list(moves)] = list(moves.values())
    return table


class CrossParser:
    """The automata of some languages over one alphabet; sign 0 stands for all characters outside it."""

    def __init__(self, samples: dict[str, str]):
        self.languages = sorted(samples)
        counts = Counter("".join(samples.values()))
        chars = [c for c, _ in sorted(counts.items(), key=lambda x: (-x[1], x[0]))[: ALPHABET - 1]]
        self.signs = len(chars) + 1
        self.lookup = np.zeros(0x110000, np.uint8)
        for i, c in enumerate(chars):
            self.lookup[ord(c)] = i + 1
        tables, self.roots, at = [], [], 0
        for language in self.languages:
            codes = self.encode(samples[language])
            table = suffix_automaton(codes[codes > 0], self.signs)
            tables.append(np.where(table > 0, table + at, 0))
            self.roots.append(at + 1)
            at += len(table)
        self.table = np.concatenate(tables).astype(np.int32).ravel() if tables else np.zeros(0, np.int32)

    def encode(self, text: str) -> np.ndarray:
        return self.lookup[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)]

    def phrases(self, texts: list[str]) -> np.ndarray:
        """Phrases that each folded text needs in each language; parsing begins anew at each segment."""
        pieces, owner = [], []
        for i, text in enumerate(texts):
            codes = self.encode(text)
            for at in range(0, len(codes), SEGMENT):
                pieces.append(codes[at : at + SEGMENT])
                owner.append(i)
        out = np.zeros((len(texts), len(self.languages)), np.int64)
        if not pieces:
            return out
        lengths = np.array([len(p) for p in pieces])
        order = np.argsort(-lengths, kind="stable")
        lanes = np.zeros((SEGMENT, len(pieces)), np.int32)
        for lane, j in enumerate(order):
            lanes[: lengths[j], lane] = pieces[j]
        lengths, owner = lengths[order], np.array(owner)[order]
        active = np.searchsorted(-lengths, -np.arange(SEGMENT), side="left")
        for k, root in enumerate(self.roots):
            state = np.full(len(pieces), root * self.signs, np.int32)
            count = np.zeros(len(pieces), np.int64)
            first = self.table[root * self.signs : (root + 1) * self.signs] * self.signs
            first[first == 0] = root * self.signs
            for t in range(int(lengths[0])):
                n = active[t]
                signs = lanes[t, :n]
                to = self.table[state[:n] + signs] * self.signs
                # A phrase begins where the last one cannot go on, and after a sign that the sample lacks.
                miss = to == 0
                count[:n] += miss | (state[:n] == root * self.signs)
                state[:n] = np.where(miss, first[signs], to)
            np.add.at(out[:, k], owner, count)
        return out

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        """Language and score of each text: 0 for `und`, else the runner-up's share of both phrase counts."""
        names, scores = ["und"] * len(texts), [0.0] * len(texts)
        some = [i for i, t in enumerate(texts) if t and LETTER.search(t)] if self.languages else []
        at = 0
        while at < len(some):
            part, chars = [], 0
            while at < len(some) and (not part or chars < LANES_CHARS):
                part.append(some[at])
                chars += len(texts[some[at]])
                at += 1
            counts = self.phrases([folded(texts[i]) for i in part])
            best = counts.argmin(axis=1)
            for row, i in enumerate(part):
                names[i] = self.languages[best[row]]
                fewest = counts[row, best[row]]
                others = np.delete(counts[row], best[row])
                scores[i] = float(others.min() / (others.min() + fewest)) if len(others) else 1.0
        return names, scores


def learn(documents: DataFrame) -> CrossParser:
    """Automata of a bounded sample of the learning rows of each language.

    Each sampled document gives an equal share of the characters, from a place that its id seeds.
    """
    work = Workspace(documents.sparkSession, "language")
    known = documents.where("lang is not null and text is not null and doc_id is not null").where(crc_mod("doc_id", 4) != 2)
    ids = work.keep(bounded_ids(known.select("doc_id", "lang"), "lang", SAMPLE_DOCUMENTS), "sample")
    seeded = F.pmod(F.xxhash64("doc_id", F.lit("place")), F.greatest(F.length("text") - SAMPLE_CHARS, F.lit(0)) + 1) + 1
    part = F.substr("text", seeded.cast("int"), F.lit(SAMPLE_CHARS))
    rows = known.join(F.broadcast(ids), ["doc_id", "lang"]).groupBy("lang", "doc_id").agg(F.max(part).alias("text")).collect()
    work.drop("sample")
    texts: dict[str, list[tuple[int, str]]] = {}
    for r in sorted(rows, key=lambda r: (r["lang"], r["doc_id"])):
        texts.setdefault(r["lang"], []).append((r["doc_id"], folded(r["text"])))
    signs = min(ALPHABET, len(set().union(*(t for own in texts.values() for _, t in own))) + 1)
    chars = min(SAMPLE_CHARS, max(256, TABLE_BYTES // (8 * signs * max(1, len(texts)))))
    samples: dict[str, str] = {}
    for lang, own in texts.items():
        width = 2 * max(1, chars // len(own))
        starts = [zlib.crc32(str(i).encode()) % (max(0, len(t) - width) + 1) for i, t in own]
        samples[lang] = " ".join(t[a : a + width] for a, (_, t) in zip(starts, own, strict=True))[:chars]
    return CrossParser({k: v for k, v in samples.items() if v.strip()})


def identify(documents: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score (0 to 1) of every row, from its whole text.

    Learns from text and lang of rows whose crc32(doc_id) mod 4 is not 2, at most SAMPLE_DOCUMENTS of them and
    SAMPLE_CHARS characters for a language (fewer if all tables would be over TABLE_BYTES).  Null texts and those without a letter are `und` with score 0, as is
    every text if no language is known; a text that needs as few phrases in two languages gets the one first in
    the alphabet.  Repeated rows are predicted alike; other columns are not read; an empty table gives an empty
    result.  held_out of a null id is null.
    """
    parser = learn(documents)
    model = documents.sparkSession.sparkContext.broadcast((parser.languages, parser.signs, np.flatnonzero(parser.lookup), parser.lookup[parser.lookup > 0], parser.roots, parser.table))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parser = CrossParser.__new__(CrossParser)
        parser.languages, parser.signs, points, codes, parser.roots, parser.table = model.value
        parser.lookup = np.zeros(0x110000, np.uint8)
        parser.lookup[points] = codes
        for batch in batches:
            names, scores = parser.predict(batch["text"].to_pylist())
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["held_out"], pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    rows = documents.select("doc_id", (crc_mod("doc_id", 4) == 2).alias("held_out"), "text")
    return rows.mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")
