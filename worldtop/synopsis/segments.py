"""Few anchored compact sets, each with candidates that cover the suffixes between it and the next older one."""

from __future__ import annotations

from dataclasses import dataclass, field

from worldtop.compact import CompactSet
from worldtop.model import RowWindow, Window
from worldtop.semantics import Row, Semantics
from worldtop.synopsis.base import Pool, Synopsis
from worldtop.synopsis.full_window import FullWindow


@dataclass(slots=True)
class Anchor:
    """Compact set of the suffix that starts at seq `boundary`, and its candidates."""

    boundary: int
    set: CompactSet
    candidates: list[Row] = field(default_factory=list)

    def narrow(self) -> None:
        """Drop candidates that can no longer enter a set of an older suffix."""
        if self.set.admitted and self.set.rows:
            self.candidates = [r for r in self.candidates if r < self.set.rows[-1]]


class SegmentQueue(Synopsis):
    """Anchors from newest to oldest, the window's own set, and the pool of rows newer than all anchors."""

    name = "segment_queue"

    def __init__(self, window: Window, sem: Semantics):
        super().__init__(window, sem)
        self.anchors: list[Anchor] = []
        self.pool = Pool()
        self.own: CompactSet | None = None

    def arrive(self, row: Row) -> None:
        if self.sem.empty_suffices():
            return
        before = len(self.anchors)
        self.expire()
        touched = self.refresh(row)
        fresh = self.admit(row)
        if fresh or touched or len(self.anchors) != before:
            self.join()
        self.settle(row)

    def age(self) -> None:
        self.expire()
        if self.own is not None and self.worn(self.own):
            self.rebuild()

    def expire(self) -> None:
        while self.anchors and self.worn(self.anchors[-1].set):
            self.anchors.pop()
        self.pool.drop_dead(self.dead)

    def refresh(self, row: Row) -> int:
        """Put a row into the anchored sets it concerns; returns how many."""
        for i, anchor in enumerate(self.anchors):
            if not anchor.set.above(row):
                return i
            anchor.set = self.inserted(anchor.set, row)
            anchor.narrow()
        return len(self.anchors)

    def admit(self, row: Row) -> int:
        """Take a row into the pool; every set that its suffixes now have becomes an anchor."""
        self.pool.add(row)
        made = 0
        while len(self.pool):
            new = self.built(self.pool.by_rank)
            if not new.admitted:
                break
            self.anchors.insert(0, Anchor(new.oldest, new))
            self.pool.keep_after(new.oldest)
            made += 1
        return made

    def join(self) -> None:
        """Collapse equal neighbours, and merge neighbours that hold less than the bound together."""
        self.shrink([*(len(a.set.rows) for a in self.anchors), *([len(self.own.rows)] if self.own else [])])
        for anchor in self.anchors[-1:]:
            anchor.candidates = [r for r in anchor.candidates if not self.dead(r)]
        i = 0
        while i + 1 < len(self.anchors):
            newer, older = self.anchors[i], self.anchors[i + 1]
            if newer.set.rows == older.set.rows:
                # All suffixes between have this set, so only what covers the older ones is needed.
                newer.candidates = older.candidates
                del self.anchors[i + 1]
                self.counts["collapses"] += 1
            elif len(newer.candidates) + len(older.candidates) < self.bound:
                extra = [r for r in older.set.rows if r[1] < newer.boundary]
                newer.candidates = sorted({*newer.candidates, *older.candidates, *extra})
                newer.narrow()
                del self.anchors[i + 1]
                self.counts["merges"] += 1
            else:
                i += 1

    def settle(self, row: Row) -> None:
        """Bring the window's own set up to date."""
        if self.own is not None and not self.worn(self.own):
            self.own = self.inserted(self.own, row)
        else:
            self.rebuild()

    def rebuild(self) -> None:
        """Build the window's set from the oldest anchor and its candidates."""
        self.counts["rebuilds"] += 1
        if not self.anchors:
            self.own = None
            return
        oldest = self.anchors[-1]
        self.own = self.inserted_many(oldest.set, [r for r in oldest.candidates if not self.dead(r)])

    def current(self) -> CompactSet:
        if self.own is not None:
            return self.own
        rows = tuple(self.pool.by_rank)
        return CompactSet(rows, self.sem.empty_suffices(), (len(rows) + 1) * self.sem.k)

    def stored(self) -> tuple[int, int]:
        rows = sum(len(a.set.rows) + len(a.candidates) for a in self.anchors)
        return rows + len(self.pool) + (len(self.own.rows) if self.own else 0), len(self.anchors) + (self.own is not None)


class BufferedSegments(SegmentQueue):
    """Segments that take up rows in batches of k times the bound; only the window's own set follows every row.

    Where the window is no longer than such a batch, it is kept whole as soon as its rows are all there, and goes
    back to segments when the bound has fallen.
    """

    name = "buffered_segments"

    def __init__(self, window: Window, sem: Semantics, buffer_rows: int | None = None):
        super().__init__(window, sem)
        self.buffer: list[Row] = []
        #: Rows newer than the newest anchor, which the next flush looks at again.
        self.carry: list[Row] = []
        self.buffer_rows = buffer_rows
        self.whole: FullWindow | None = None

    def batch(self) -> int:
        """Rows between two flushes."""
        return self.buffer_rows or self.sem.k * self.bound

    def short(self) -> bool:
        """Whether the window is no longer than a batch."""
        return isinstance(self.window, RowWindow) and self.window.rows <= self.batch()

    def keep_whole(self) -> None:
        """Keep the rows of the window as they are."""
        self.whole = FullWindow(self.window, self.sem)
        self.whole.seq, self.whole.ts = self.seq, self.ts
        self.whole.by_age.extend(self.carry + self.buffer)
        self.whole.by_rank = sorted(self.whole.by_age)
        self.whole.set = self.built(self.whole.by_rank)
        self.carry, self.buffer, self.own = [], [], None
        self.counts["switches"] += 1

    def arrive(self, row: Row) -> None:
        if self.sem.empty_suffices():
            return
        if self.whole is not None:
            before = self.whole.set
            self.whole.offer(row)
            if self.whole.set is not before:
                self.noted(self.whole.set)
                self.shrink([len(self.whole.set.rows)])
            if not self.short():
                self.buffer, self.own, self.whole = list(self.whole.by_age), self.whole.set if self.whole.set.admitted else None, None
                self.counts["switches"] += 1
                self.flush()
            return
        self.expire()
        self.buffer.append(row)
        self.settle(row)
        if self.short() and not self.anchors and (len(self.carry) + len(self.buffer) == min(self.window.rows, self.counts["rows"])):
            self.keep_whole()
        elif len(self.buffer) >= self.batch():
            self.flush()

    def age(self) -> None:
        if self.whole is not None:
            self.whole.lapse(self.ts)
        else:
            super().age()

    def expire(self) -> None:
        super().expire()
        for rows in (self.carry, self.buffer):
            if rows and self.dead(rows[0]):
                del rows[: next((i for i, r in enumerate(rows) if not self.dead(r)), len(rows))]

    def rebuild(self) -> None:
        self.counts["rebuilds"] += 1
        if self.anchors:
            # The carry is part of every anchored suffix; only the buffer is news to the set.
            oldest = self.anchors[-1]
            self.own = self.inserted_many(oldest.set, [r for r in oldest.candidates if not self.dead(r)] + self.buffer)
            return
        made = self.built(sorted(self.carry + self.buffer))
        self.own = made if made.admitted else None

    def flush(self) -> None:
        """Put the buffer into the anchors, and cut what is newer than them into new segments."""
        self.counts["flushes"] += 1
        for anchor in self.anchors:
            new = self.inserted_many(anchor.set, self.buffer)
            if new is not anchor.set:
                anchor.set = new
                anchor.narrow()
        rows = self.carry + self.buffer
        self.buffer, self.carry = [], rows
        low, high = 0, len(rows) - 1
        if not self.built(sorted(rows)).admitted:
            self.join()
            return
        while low < high:  # the last start from which the rows have a set
            middle = (low + high + 1) // 2
            if self.built(sorted(rows[middle:])).admitted:
                low = middle
            else:
                high = middle - 1
        self.carry = rows[low + 1 :]
        chain: list[Anchor] = []
        at = low
        while at >= 0:
            anchor = Anchor(rows[at][1], self.built(sorted(rows[at:])))
            at -= 1
            while at >= 0 and len(anchor.candidates) < self.bound:
                if rows[at] < anchor.set.rows[-1]:
                    anchor.candidates.append(rows[at])
                at -= 1
            anchor.candidates.sort()
            chain.append(anchor)
        self.anchors[:0] = chain
        self.join()

    def current(self) -> CompactSet:
        if self.whole is not None:
            return self.whole.current()
        if self.own is not None:
            return self.own
        rows = tuple(sorted(self.carry + self.buffer))
        return CompactSet(rows, self.sem.empty_suffices(), (len(rows) + 1) * self.sem.k)

    def stored(self) -> tuple[int, int]:
        if self.whole is not None:
            return self.whole.stored()
        rows, sets = super().stored()
        return rows + len(self.buffer) + len(self.carry), sets
