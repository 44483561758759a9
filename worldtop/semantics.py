"""The four answers to "top k" over uncertain rows, and when a rank prefix suffices for each.

A walk reads rows best first and keeps the count profile; `admitted` says that no later row can change
the answer, and stays true once it is.  Rows are tuples (-score, seq, prob, ts), so their natural order is rank
order.  SLACK allows for rounding in the comparisons; what it lets pass is tied to 1e-12.
"""

from __future__ import annotations

import heapq
import math
from dataclasses import dataclass

SLACK = 1 - 1e-12
#: Chances that agree in so many decimal places are ties, which the better rank wins.
PLACES = 9
Row = tuple[float, int, float, int]
#: position (or rank), row or None, probability
Answer = list[tuple[int, Row | None, float]]


class Walk:
    """Profile after the rows pushed so far."""

    __slots__ = ("k", "cnt", "room", "d")

    def __init__(self, k: int):
        self.k, self.d = k, 0
        self.cnt = [1.0] + [0.0] * (k - 1)
        self.room = 1.0

    def advance(self, p: float) -> None:
        # Added from left to right, as the SQL forms do, so that equal chances come out equal.
        q, fewer, total, cnt = 1 - p, 0.0, 0.0, self.cnt
        for j, same in enumerate(cnt):
            new = same * q + fewer * p
            cnt[j] = new
            total += new
            fewer = same
        self.room = total
        self.d += 1

    @property
    def cells(self) -> int:
        return (self.d + 1) * self.k


class MemberWalk(Walk):
    __slots__ = ("best",)

    def __init__(self, k: int):
        super().__init__(k)
        self.best: list[float] = []

    def push(self, p: float) -> bool:
        inc = p * self.room
        if len(self.best) < self.k:
            heapq.heappush(self.best, inc)
        elif inc > self.best[0]:
            heapq.heapreplace(self.best, inc)
        self.advance(p)
        return len(self.best) == self.k and self.best[0] >= self.room * SLACK


class ThresholdWalk(Walk):
    __slots__ = ("tau",)

    def __init__(self, k: int, tau: float):
        super().__init__(k)
        self.tau = tau

    def push(self, p: float) -> bool:
        self.advance(p)
        return self.room <= self.tau


class WinnerWalk(Walk):
    __slots__ = ("best",)

    def __init__(self, k: int):
        super().__init__(k)
        self.best = 0.0

    def push(self, p: float) -> bool:
        self.best = max(self.best, p * self.cnt[-1])
        self.advance(p)
        return self.best >= max(self.cnt) * SLACK


class VectorWalk(Walk):
    """Log-weights: of the k likeliest rows so far existing and the others not, and of each row's likelier state."""

    __slots__ = ("chosen", "taken", "left", "running", "best", "at")

    def __init__(self, k: int):
        super().__init__(k)
        self.chosen: list[tuple[float, int]] = []
        self.taken = self.left = self.running = 0.0
        self.best, self.at = -math.inf, 0

    def push(self, p: float) -> bool:
        entry = (p, -self.d)
        out = entry
        if len(self.chosen) < self.k:
            heapq.heappush(self.chosen, entry)
            out = None
        elif entry > self.chosen[0]:
            out = heapq.heapreplace(self.chosen, entry)
        if out != entry:
            self.taken += math.log(p) - (math.log(out[0]) if out else 0)
        if out:
            self.left += math.log1p(-out[0]) if out[0] < 1 else -math.inf
        self.running += math.log(max(p, 1 - p))
        self.advance(p)
        if self.d >= self.k and self.taken + self.left > self.best + 1e-12:
            self.best, self.at = self.taken + self.left, self.d
        return self.d >= self.k and self.best >= self.running - 1e-12


@dataclass(frozen=True)
class MostProbableK:
    """The k rows with the largest chance to be among the k best that exist."""

    k: int
    name = "member"

    def walk(self) -> MemberWalk:
        return MemberWalk(self.k)

    def empty_suffices(self) -> bool:
        return False

    def answer(self, rows: list[Row]) -> Answer:
        walk = Walk(self.k)
        found = []
        for row in rows:
            inc = row[2] * walk.room
            found.append((-round(inc, PLACES), row, inc))
            walk.advance(row[2])
        return [(i + 1, row, inc) for i, (_, row, inc) in enumerate(heapq.nsmallest(self.k, found))]


@dataclass(frozen=True)
class ThresholdK:
    """All rows whose chance to be among the k best is over tau."""

    k: int
    tau: float
    name = "threshold"

    def __post_init__(self) -> None:
        if self.tau < 0:
            raise ValueError("tau is negative")

    def walk(self) -> ThresholdWalk:
        return ThresholdWalk(self.k, self.tau)

    def empty_suffices(self) -> bool:
        return self.tau >= 1

    def answer(self, rows: list[Row]) -> Answer:
        walk = Walk(self.k)
        found = []
        for row in rows:
            inc = row[2] * walk.room
            if inc > self.tau:
                found.append((-round(inc, PLACES), row, inc))
            walk.advance(row[2])
        return [(i + 1, row, inc) for i, (_, row, inc) in enumerate(sorted(found))]


@dataclass(frozen=True)
class WinnerPerRank:
    """For each rank up to k, the row likeliest to have it; none for a rank that no world reaches."""

    k: int
    name = "rank_winner"

    def walk(self) -> WinnerWalk:
        return WinnerWalk(self.k)

    def empty_suffices(self) -> bool:
        return False

    def answer(self, rows: list[Row]) -> Answer:
        walk = Walk(self.k)
        best: list[tuple[float, Row | None]] = [(0.0, None)] * self.k
        for row in rows:
            for j, c in enumerate(walk.cnt):
                if row[2] * c > best[j][0]:
                    best[j] = (row[2] * c, row)
            walk.advance(row[2])
        return [(j + 1, row, chance) for j, (chance, row) in enumerate(best)]


@dataclass(frozen=True)
class MostProbableVector:
    """The list of k rows with the largest chance to be exactly the k best; nothing with fewer than k rows."""

    k: int
    name = "vector"

    def walk(self) -> VectorWalk:
        return VectorWalk(self.k)

    def empty_suffices(self) -> bool:
        return False

    def answer(self, rows: list[Row]) -> Answer:
        walk = VectorWalk(self.k)
        for row in rows:
            walk.push(row[2])
        if len(rows) < self.k or walk.best == -math.inf:
            return []
        chosen = sorted(heapq.nlargest(self.k, ((r[2], -i) for i, r in enumerate(rows[: walk.at]))), key=lambda x: -x[1])
        return [(place + 1, rows[-minus], math.exp(walk.best)) for place, (_, minus) in enumerate(chosen)]


class AllWalk:
    __slots__ = ("parts", "done")

    def __init__(self, parts: list):
        self.parts, self.done = parts, [False] * len(parts)

    def push(self, p: float) -> bool:
        self.done = [walk.push(p) or done for walk, done in zip(self.parts, self.done, strict=True)]
        return all(self.done)

    @property
    def cells(self) -> int:
        return sum(walk.cells for walk in self.parts)


@dataclass(frozen=True)
class AllOf:
    """Several answers at once: the rank prefix that suffices for all of them."""

    parts: tuple
    name = "all"

    @property
    def k(self) -> int:
        return max(part.k for part in self.parts)

    def walk(self) -> AllWalk:
        return AllWalk([part.walk() for part in self.parts])

    def empty_suffices(self) -> bool:
        return all(part.empty_suffices() for part in self.parts)


Semantics = MostProbableK | ThresholdK | WinnerPerRank | MostProbableVector


def semantics(name: str, k: int, tau: float = 0.3) -> Semantics:
    """By name: member, threshold, rank_winner or vector."""
    kinds = {"member": MostProbableK, "rank_winner": WinnerPerRank, "vector": MostProbableVector}
    return ThresholdK(k, tau) if name == "threshold" else kinds[name](k)
