"""What all sliding-window synopses share: counters, and the steps of a window."""

from __future__ import annotations

from bisect import insort
from collections import Counter

from worldtop.compact import CompactSet, build, insert, insert_many
from worldtop.model import Window
from worldtop.semantics import Answer, Row, Semantics

ROW_BYTES, CELL_BYTES = 6, 4


class Synopsis:
    """One stream's state.  Rows arrive by ascending seq; after each, `answer` is that of the window."""

    name = ""

    def __init__(self, window: Window, sem: Semantics):
        self.window, self.sem = window, sem
        self.seq, self.ts = 0, 0
        self.counts: Counter[str] = Counter()
        self.bound = 1

    def offer(self, row: Row) -> None:
        """Take up the next row; rows that leave the window by it go."""
        self.seq, self.ts = row[1], row[3]
        self.counts["rows"] += 1
        self.arrive(row)

    def arrive(self, row: Row) -> None:
        raise NotImplementedError

    def lapse(self, ts: int) -> None:
        """Let time pass without a row."""
        self.ts = max(self.ts, ts)
        self.age()

    def age(self) -> None:
        """Drop what has left the window."""

    def current(self) -> CompactSet:
        """Compact set of the window, or all its rows if it has none."""
        raise NotImplementedError

    def stored(self) -> tuple[int, int]:
        """Rows kept, one in several sets counting each time, and sets kept."""
        raise NotImplementedError

    def answer(self) -> Answer:
        return self.sem.answer(list(self.current().rows))

    def metrics(self) -> dict[str, int]:
        rows, sets = self.stored()
        cells = (len(self.current().rows) + 1) * self.sem.k
        return {"rows_stored": rows, "cells": cells, "space_bytes": ROW_BYTES * rows + CELL_BYTES * cells, "sets": sets}

    def dead(self, row: Row) -> bool:
        return self.window.dead(row, self.seq, self.ts)

    def worn(self, kept: CompactSet) -> bool:
        """Whether a set has lost a row."""
        return kept.eldest is not None and self.dead(kept.eldest)

    def built(self, rows) -> CompactSet:
        out = build(rows, self.sem)
        self.noted(out)
        return out

    def noted(self, made: CompactSet) -> None:
        self.counts["builds"] += 1
        self.counts["cells_computed"] += made.cells
        # The bound on set sizes follows the largest one by factors of two.
        if made.admitted and len(made.rows) > self.bound:
            self.bound *= 2 ** (-(-len(made.rows) // self.bound) - 1).bit_length()
            self.counts["doublings"] += 1

    def shrink(self, sizes) -> None:
        """Let the bound follow the largest set kept downwards, by factors of two, once it is four times that."""
        most = max(sizes, default=self.bound)
        while self.bound >= 4 * max(1, most):
            self.bound //= 2
            self.counts["halvings"] += 1

    def inserted(self, old: CompactSet, row: Row) -> CompactSet:
        self.counts["touched"] += 1
        out = insert(old, row, self.sem)
        if out is not old:
            self.noted(out)
        return out

    def inserted_many(self, old: CompactSet, rows: list[Row]) -> CompactSet:
        out = insert_many(old, rows, self.sem)
        if out is not old:
            self.noted(out)
        return out


class InsertOnly(Synopsis):
    """One compact set of everything so far; nothing leaves."""

    name = "insert_only"

    def __init__(self, window: Window, sem: Semantics):
        super().__init__(window, sem)
        self.set = build((), sem)

    def arrive(self, row: Row) -> None:
        self.set = self.inserted(self.set, row)

    def current(self) -> CompactSet:
        return self.set

    def stored(self) -> tuple[int, int]:
        return len(self.set.rows), 1


class Pool:
    """Young rows whose suffixes have no compact set, by age and by rank."""

    def __init__(self) -> None:
        self.by_age: list[Row] = []
        self.by_rank: list[Row] = []

    def __len__(self) -> int:
        return len(self.by_age)

    def add(self, row: Row) -> None:
        self.by_age.append(row)
        insort(self.by_rank, row)

    def keep_after(self, seq: int) -> None:
        self.by_age = [r for r in self.by_age if r[1] > seq]
        self.by_rank = [r for r in self.by_rank if r[1] > seq]

    def drop_dead(self, dead) -> None:
        if self.by_age and dead(self.by_age[0]):
            n = next((i for i, r in enumerate(self.by_age) if not dead(r)), len(self.by_age))
            self.keep_after(self.by_age[n - 1][1])
