"""Compact sets: the shortest rank prefix that answers a query for a set, and how it takes up new rows."""

from __future__ import annotations

from bisect import insort
from collections.abc import Iterable
from dataclasses import dataclass
from operator import itemgetter

from worldtop.semantics import Row, Semantics

AGE = itemgetter(1)


@dataclass(slots=True)
class CompactSet:
    """Rows in rank order; not admitted: all the rows of a set that has no compact set."""

    rows: tuple[Row, ...]
    admitted: bool
    cells: int
    eldest: Row | None = None

    def __post_init__(self) -> None:
        if self.rows and self.eldest is None:
            self.eldest = min(self.rows, key=AGE)

    @property
    def oldest(self) -> int:
        return self.eldest[1] if self.rows else -1

    @property
    def last(self) -> Row | None:
        return self.rows[-1] if self.rows else None

    def above(self, row: Row) -> bool:
        """Whether a row ranks above the last member, or nothing is settled yet."""
        return not self.admitted or bool(self.rows) and row < self.rows[-1]


def build(rows: Iterable[Row], sem: Semantics) -> CompactSet:
    """Compact set of rows in rank order; reads no further than its end."""
    if sem.empty_suffices():
        return CompactSet((), True, sem.k)
    walk, taken = sem.walk(), []
    for row in rows:
        taken.append(row)
        if walk.push(row[2]):
            return CompactSet(tuple(taken), True, walk.cells)
    return CompactSet(tuple(taken), False, walk.cells)


def insert_many(old: CompactSet, rows: Iterable[Row], sem: Semantics) -> CompactSet:
    """Compact set after more rows: those below the last member change nothing, others are built in."""
    new = [r for r in rows if old.above(r)]
    if not new:
        return old
    if len(new) == 1:
        union = list(old.rows)
        insort(union, new[0])
    else:
        union = sorted((*old.rows, *new))
    built = build(union, sem)
    # A longer prefix suffices as well, should rounding keep a set that admitted from doing so.
    return built if built.admitted or not old.admitted else CompactSet(tuple(union), True, built.cells)


def insert(old: CompactSet, row: Row, sem: Semantics) -> CompactSet:
    return insert_many(old, (row,), sem)


def merge(a: CompactSet, b: CompactSet, sem: Semantics) -> CompactSet:
    """Compact set of the union of two disjoint sets, from their compact sets (or all rows of one that has none)."""
    built = build(sorted((*a.rows, *b.rows)), sem)
    if built.admitted or not (a.admitted or b.admitted):
        return built
    return CompactSet(built.rows, True, built.cells)
