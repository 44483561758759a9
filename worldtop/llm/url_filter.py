"""URL filter: a sorted digest array, memory-mapped by the Python workers.

The rule list becomes one file: 64-bit xxhash keys in ascending order, then for each key its verdict and
the full rule string.  Spark's file distribution puts it on every executor once; workers map it, so its
pages are shared and the list may exceed a worker's heap.  A batch of urls becomes an array of candidate
keys (each host suffix at a label boundary x each path prefix whose length occurs among the rules), which
one vectorised binary search probes.  A hit counts only if the stored string equals the candidate.
"""

from __future__ import annotations

import tempfile
from collections.abc import Iterable, Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import SparkFiles
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
URL = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def rule_key(host: str, path: str) -> tuple[int, bytes]:
    """Digest and stored string of a rule or candidate; the separator keeps host and path apart."""
    whole = f"{host}\x00{path}".encode("utf-8", "surrogatepass")
    return xxhash.xxh64_intdigest(whole), whole


def write_digest_array(rules: Iterable[tuple[str, str, str]], path: Path) -> None:
    """Write (verdict, host, path) rules: counts, keys, string offsets, verdicts, strings.

    Two rules of one host and path raise ValueError, as do an empty host and an unknown verdict.
    """
    rows = []
    for verdict, host, rest in rules:
        if verdict not in ("allow", "block") or not host:
            raise ValueError(f"not a rule: {verdict} {host}{rest}")
        rows.append((*rule_key(host.translate(str.maketrans(UPPER, LOWER)), rest), verdict == "block"))
    rows.sort()
    if len({whole for _, whole, _ in rows}) < len(rows):
        raise ValueError("a host and path has two rules")
    lengths = sorted({len(whole.split(b"\x00", 1)[1].decode("utf-8", "surrogatepass")) for _, whole, _ in rows})
    with path.open("wb") as out:
        out.write(np.array([len(rows), len(lengths)], np.int64).tobytes())
        out.write(np.array(lengths, np.int64).tobytes())
        out.write(np.array([key for key, _, _ in rows], np.uint64).tobytes())
        out.write(np.cumsum([0, *(len(whole) for _, whole, _ in rows)], dtype=np.int64).tobytes())
        out.write(bytes(block for _, _, block in rows))
        out.write(b"".join(whole for _, whole, _ in rows))


class DigestArray:
    """A mapped rule file."""

    def __init__(self, path: str):
        self.raw = np.memmap(path, np.uint8, "r")
        n, m = (int(x) for x in self.raw[:16].view(np.int64))
        at = 16
        self.lengths = [int(x) for x in self.raw[at : at + 8 * m].view(np.int64)]
        at += 8 * m
        self.keys = self.raw[at : at + 8 * n].view(np.uint64)
        at += 8 * n
        self.offsets = self.raw[at : at + 8 * (n + 1)].view(np.int64)
        at += 8 * (n + 1)
        self.blocks = self.raw[at : at + n]
        self.strings = self.raw[at + n :]

    def probe(self, keys: np.ndarray) -> np.ndarray:
        """First position of each key, or -1."""
        if not len(self.keys) or not len(keys):
            return np.full(len(keys), -1)
        at = np.searchsorted(self.keys, keys)
        return np.where(self.keys[np.minimum(at, len(self.keys) - 1)] == keys, at, -1)

    def confirm(self, at: int, key: int, whole: bytes) -> int:
        """Position of the rule whose full string is whole, among those of this key; else -1."""
        while at < len(self.keys) and int(self.keys[at]) == key:
            if self.strings[self.offsets[at] : self.offsets[at + 1]].tobytes() == whole:
                return at
            at += 1
        return -1

    def judge(self, hosts: list[str], paths: list[str]) -> tuple[list[str | None], list[str]]:
        """Rule string and verdict of each host and path."""
        owner, keys, wholes = [], [], []
        for i, (host, path) in enumerate(zip(hosts, paths, strict=True)):
            suffix = host
            while suffix:
                for n in self.lengths:
                    if n > len(path):
                        break
                    key, whole = rule_key(suffix, path[:n])
                    owner.append(i)
                    keys.append(key)
                    wholes.append(whole)
                suffix = suffix.partition(".")[2]
        best: dict[int, tuple[int, int, int]] = {}
        found = self.probe(np.array(keys, np.uint64))
        for j in np.flatnonzero(found >= 0):
            at = self.confirm(int(found[j]), keys[j], wholes[j])
            if at >= 0:
                rank = (len(wholes[j]), wholes[j].index(b"\x00"), at)
                best[owner[j]] = max(best.get(owner[j], rank), rank)
        rules, verdicts = [None] * len(hosts), ["allow"] * len(hosts)
        for i, (_, _, at) in best.items():
            whole = self.strings[self.offsets[at] : self.offsets[at + 1]].tobytes()
            rules[i] = whole.decode("utf-8", "surrogatepass").replace("\x00", "", 1)
            verdicts[i] = "block" if self.blocks[at] else "allow"
        return rules, verdicts


def filter_urls(pages: DataFrame, rules: Iterable[tuple[str, str, str]]) -> DataFrame:
    """Judge every page's url: page_id, host, path, rule, verdict.

    host: after the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; path: from there up to
    ``?``, ``#`` or the end.  A rule fits its host and all subdomains if the path starts with the rule's; the
    longest rule string wins (then the longer host).  No rule: rule null, verdict allow, as the list holds
    nothing against it.  A null url or one without ``://`` has empty host and path.  Repeated rows stay
    repeated, an empty table gives an empty result, columns other than page_id and url are not read.
    """
    spark = pages.sparkSession
    rules = list(rules)
    name = f"url-rules-{xxhash.xxh128_hexdigest(repr(rules))}.bin"
    local = Path(tempfile.mkdtemp(prefix="worldtop-rules-")) / name
    write_digest_array(rules, local)
    if not any(path.rpartition("/")[2] == name for path in spark.sparkContext.listFiles):  # a list's name is its digest
        spark.sparkContext.addFile(str(local))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        array = DigestArray(SparkFiles.get(name))
        for batch in batches:
            found, verdicts = array.judge(batch["host"].to_pylist(), batch["path"].to_pylist())
            yield pa.RecordBatch.from_arrays(
                [batch["page_id"], batch["host"], batch["path"], pa.array(found, pa.string()), pa.array(verdicts, pa.string())],
                names=["page_id", "host", "path", "rule", "verdict"],
            )

    url = F.coalesce(F.col("url"), F.lit(""))
    parsed = pages.select("page_id", F.translate(F.regexp_extract(url, URL, 1), UPPER, LOWER).alias("host"), F.regexp_extract(url, URL, 2).alias("path"))
    kind = dict(parsed.dtypes)["page_id"]
    return parsed.mapInArrow(run, f"page_id {kind}, host string, path string, rule string, verdict string")
