"""Queue of the distinct compact sets of all suffixes of the window."""

from __future__ import annotations

from worldtop.compact import CompactSet
from worldtop.model import Window
from worldtop.semantics import Row, Semantics
from worldtop.synopsis.base import Pool, Synopsis


class SetQueue(Synopsis):
    """Sets from the newest suffix to the oldest; the last is the window's.  The pool holds what is newer than all."""

    name = "set_queue"

    def __init__(self, window: Window, sem: Semantics):
        super().__init__(window, sem)
        self.sets: list[CompactSet] = []
        self.pool = Pool()
        self.all_in = self.built(())

    def arrive(self, row: Row) -> None:
        self.expire()
        changed = self.refresh(row)
        untouched = len(self.sets) - changed
        self.admit(row)
        self.thin(untouched)

    def expire(self) -> None:
        while self.sets and self.worn(self.sets[-1]):
            self.sets.pop()
        self.pool.drop_dead(self.dead)

    def age(self) -> None:
        self.expire()

    def refresh(self, row: Row) -> int:
        """Put a row into the sets it concerns, and count them: once it ranks below one's last member, it does so for all older ones."""
        for i, old in enumerate(self.sets):
            if not old.above(row):
                return i
            self.sets[i] = self.inserted(old, row)
        return len(self.sets)

    def admit(self, row: Row) -> None:
        """Take a row into the pool, and move every set that its suffixes now have to the queue."""
        if self.sem.empty_suffices():
            return
        self.pool.add(row)
        while len(self.pool):
            new = self.built(self.pool.by_rank)
            if not new.admitted:
                self.all_in = new
                break
            self.sets.insert(0, new)
            self.pool.keep_after(new.oldest)

    def thin(self, untouched: int) -> None:
        """Drop sets that equal their newer neighbour; only the oldest `untouched` ones stand as they were."""
        kept: list[CompactSet] = []
        last = len(self.sets) - untouched
        for i, own in enumerate(self.sets):
            if i > last:
                kept += self.sets[i:]
                break
            if not kept or kept[-1].rows != own.rows:
                kept.append(own)
        self.sets = kept

    def current(self) -> CompactSet:
        if self.sets:
            return self.sets[-1]
        rows = tuple(self.pool.by_rank)
        return CompactSet(rows, self.sem.empty_suffices(), (len(rows) + 1) * self.sem.k)

    def stored(self) -> tuple[int, int]:
        return len(self.pool) + sum(len(s.rows) for s in self.sets), len(self.sets)


class DeltaQueue(SetQueue):
    """The same sets, of which only the newest is whole; each older one is kept as rows added to and removed from its newer neighbour."""

    name = "delta_queue"

    def __init__(self, window: Window, sem: Semantics):
        super().__init__(window, sem)
        self.newest: CompactSet | None = None
        self.changes: list[tuple[tuple[Row, ...], tuple[Row, ...]]] = []
        self.window_set: CompactSet | None = None

    def decoded(self) -> list[CompactSet]:
        if self.newest is None:
            return []
        out, rows = [self.newest], set(self.newest.rows)
        for added, removed in self.changes:
            rows = (rows - set(removed)) | set(added)
            ordered = tuple(sorted(rows))
            out.append(CompactSet(ordered, True, (len(ordered) + 1) * self.sem.k))
        return out

    def arrive(self, row: Row) -> None:
        # Only sets up to the first that the row leaves alone are decoded for it, the others keep their changes.
        oldest_gone = self.window_set is not None and self.worn(self.window_set)
        if oldest_gone or self.newest is None:
            self.sets, tail = self.decoded(), []
        else:
            self.sets, tail = self.prefix(row)
        super().arrive(row)
        self.encode(tail)

    def age(self) -> None:
        self.sets = self.decoded()
        super().expire()
        self.encode([])

    def prefix(self, row: Row) -> tuple[list[CompactSet], list[tuple]]:
        """The sets that a row concerns and one more, and the changes of those beyond."""
        out, rows = [self.newest], set(self.newest.rows)
        used = 0
        while used < len(self.changes) and out[-1].above(row):
            added, removed = self.changes[used]
            rows = (rows - set(removed)) | set(added)
            ordered = tuple(sorted(rows))
            out.append(CompactSet(ordered, True, (len(ordered) + 1) * self.sem.k))
            used += 1
        self.counts["decoded"] += len(out)
        return out, self.changes[used:]

    def expire(self) -> None:
        if self.window_set is None or self.worn(self.window_set):
            super().expire()
        else:
            self.pool.drop_dead(self.dead)

    def encode(self, tail: list[tuple]) -> None:
        if not self.sets:
            self.newest, self.changes, self.window_set = None, [], None
            return
        self.newest = self.sets[0]
        changes = []
        for newer, older in zip(self.sets, self.sets[1:], strict=False):
            a, b = set(newer.rows), set(older.rows)
            changes.append((tuple(sorted(b - a)), tuple(sorted(a - b))))
        if not tail:
            self.window_set = self.sets[-1]
        self.changes = changes + tail
        self.sets = []

    def current(self) -> CompactSet:
        return self.window_set or super().current()

    def stored(self) -> tuple[int, int]:
        kept = len(self.newest.rows) + sum(len(a) + len(r) for a, r in self.changes) if self.newest else 0
        if self.changes and self.window_set is not None:
            kept += len(self.window_set.rows)
        return len(self.pool) + kept, len(self.changes) + (self.newest is not None)
