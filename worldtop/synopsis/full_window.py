"""Baselines: recomputation from the window's rows, and the whole window with one maintained compact set."""

from __future__ import annotations

from bisect import bisect_left, insort
from collections import deque

from worldtop.compact import CompactSet
from worldtop.model import Window
from worldtop.semantics import Answer, Row, Semantics
from worldtop.synopsis.base import Synopsis


class FullWindow(Synopsis):
    """All rows by age and by rank; the set is built anew only when a member leaves or a row ranks above its last."""

    name = "full_window"

    def __init__(self, window: Window, sem: Semantics):
        super().__init__(window, sem)
        self.by_age: deque[Row] = deque()
        self.by_rank: list[Row] = []
        self.set = self.built(())

    def arrive(self, row: Row) -> None:
        stale = self.drop_dead() or self.set.above(row)
        self.by_age.append(row)
        insort(self.by_rank, row)
        if stale:
            self.set = self.built(self.by_rank)

    def drop_dead(self) -> bool:
        """Whether a row has left that the set rests on."""
        stale = False
        while self.by_age and self.dead(self.by_age[0]):
            gone = self.by_age.popleft()
            del self.by_rank[bisect_left(self.by_rank, gone)]
            stale = stale or not self.set.admitted or bool(self.set.rows) and gone <= self.set.rows[-1]
        return stale

    def age(self) -> None:
        if self.drop_dead():
            self.set = self.built(self.by_rank)

    def current(self) -> CompactSet:
        return self.set

    def stored(self) -> tuple[int, int]:
        return len(self.by_age), 1


class Recompute(FullWindow):
    """Answers from all rows of the window, without compact sets."""

    name = "recompute"

    def arrive(self, row: Row) -> None:
        self.drop_dead()
        self.by_age.append(row)
        insort(self.by_rank, row)
        self.set = CompactSet(tuple(self.by_rank), False, (len(self.by_rank) + 1) * self.sem.k)
        self.counts["cells_computed"] += self.set.cells

    def age(self) -> None:
        if self.drop_dead():
            self.set = CompactSet(tuple(self.by_rank), False, (len(self.by_rank) + 1) * self.sem.k)

    def answer(self) -> Answer:
        return self.sem.answer(self.by_rank)
