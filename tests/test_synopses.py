"""Every method against recomputation at every position, and what their states promise."""

import random

import pytest

from worldtop.compact import CompactSet, build
from worldtop.model import RowWindow, TimeWindow
from worldtop.semantics import MostProbableK, semantics
from worldtop.streaming.codec import dump, load
from worldtop.synopsis import METHODS, synopsis
from worldtop.synopsis.segments import SegmentQueue

KINDS = [m for m in METHODS if m != "insert_only"]


def stream(rnd, n, low=False, order="random"):
    ts = 0
    for i in range(1, n + 1):
        ts += rnd.choice([0, 5, 10, 15, 40])
        score = {"random": rnd.random(), "falling": -i, "rising": i}[order] if rnd.random() < 0.9 else 0.5
        p = 1.0 if rnd.random() < 0.03 else max(0.01, rnd.random() * (0.4 if low else 1))
        yield (-score, i, p, ts)


def near(a, b):
    return len(a) == len(b) and all(x[:2] == y[:2] and abs(x[2] - y[2]) < 1e-9 for x, y in zip(a, b, strict=True))


@pytest.mark.parametrize("name", ["member", "threshold", "rank_winner", "vector"])
@pytest.mark.parametrize("seed", range(12))
def test_all_methods_agree(name, seed):
    rnd = random.Random(f"{name}{seed}")
    sem = semantics(name, rnd.choice([1, 2, 3]), rnd.choice([0.0, 0.1, 0.3, 0.5, 1.0]))
    w = rnd.choice([1, 3, 10, 40, 120])
    window = RowWindow(w) if rnd.random() < 0.7 else TimeWindow(w * 10)
    states = {m: synopsis(m, window, sem) for m in KINDS}
    for row in stream(rnd, 3 * w + 40, rnd.random() < 0.5, rnd.choice(["random", "random", "falling", "rising"])):
        for s in states.values():
            s.offer(row)
        if rnd.random() < 0.1:
            for s in states.values():
                s.lapse(row[3] + 25)
        want = states["recompute"].answer()
        for m, s in states.items():
            assert near(s.answer(), want), (m, row)
        queue, deltas = states["set_queue"], states["delta_queue"]
        assert [s.rows for s in deltas.decoded()] == [s.rows for s in queue.sets]


def test_set_queue_holds_every_distinct_suffix_set():
    rnd, sem, w = random.Random(3), MostProbableK(2), 30
    queue, rows = synopsis("set_queue", RowWindow(w), sem), []
    for row in stream(rnd, 200):
        queue.offer(row)
        rows = [*rows, row][-w:]
        want = []
        for i in range(len(rows) - 1, -1, -1):
            made = build(sorted(rows[i:]), sem)
            if made.admitted and (not want or want[-1] != made.rows):
                want.append(made.rows)
        assert [s.rows for s in queue.sets] == want


def changing(rnd, n):
    """Rows whose probabilities are low, then high, then low: compact sets grow, shrink and grow again."""
    for i in range(1, n + 1):
        p = rnd.uniform(0.02, 0.08) if i <= n // 3 or i > 2 * n // 3 else rnd.uniform(0.9, 1.0)
        yield (-rnd.random(), i, p, 10 * i)


@pytest.mark.parametrize("method", ["segment_queue", "buffered_segments"])
def test_bound_follows_the_sets_both_ways(method):
    rnd, sem = random.Random(8), MostProbableK(2)
    state, base = synopsis(method, RowWindow(400), sem), synopsis("recompute", RowWindow(400), sem)
    bounds = []
    for row in changing(rnd, 4500):
        state.offer(row)
        base.offer(row)
        bounds.append(state.bound)
        if row[1] % 7 == 0:
            assert near(state.answer(), base.answer()), row
    assert state.counts["halvings"] > 0 and state.counts["doublings"] > 0
    assert bounds[2900] < max(bounds[:1500]) and max(bounds[3100:]) > bounds[2900]


def test_short_windows_are_kept_whole():
    """Where a batch is no shorter than the window, it is kept whole, and goes back to segments as sets shrink."""
    rnd, sem, w = random.Random(9), MostProbableK(3), 150
    state, base = synopsis("buffered_segments", RowWindow(w), sem), synopsis("recompute", RowWindow(w), sem)
    whole = []
    for row in changing(rnd, 3000):
        state.offer(row)
        base.offer(row)
        whole.append(state.whole is not None)
        assert near(state.answer(), base.answer()), row
        if row[1] % 50 == 0:
            state, _ = load(dump(state, None), "buffered_segments", RowWindow(w), sem)
    assert whole[900] and not whole[1990] and whole[-1] and state.counts["switches"] >= 3


def test_deltas_count_the_set_of_the_window():
    state = synopsis("delta_queue", RowWindow(60), MostProbableK(3))
    for row in stream(random.Random(4), 200):
        state.offer(row)
    held = len(state.pool) + len(state.newest.rows) + sum(len(a) + len(r) for a, r in state.changes) + len(state.window_set.rows)
    assert state.changes and state.stored()[0] == held


@pytest.mark.parametrize("method", ["segment_queue", "buffered_segments"])
def test_candidates_stay_within_the_bound(method):
    """Anchors hold at most the bound of candidates; two neighbours of the unbuffered queue hold the bound together or more."""
    state, most = synopsis(method, RowWindow(300), MostProbableK(3)), 0
    for row in stream(random.Random(6), 1500):
        state.offer(row)
        most = max(state.bound, most if state.anchors else 0)  # what an anchor took up before the bound fell stays
        assert all(len(a.candidates) <= most for a in state.anchors)
        if method == "segment_queue":
            assert all(len(a.candidates) + len(b.candidates) >= state.bound for a, b in zip(state.anchors, state.anchors[1:], strict=False))


@pytest.mark.parametrize("method", ["segment_queue", "buffered_segments"])
def test_segments_cover_the_suffixes_between(method):
    rnd, sem, w = random.Random(5), MostProbableK(2), 60
    state, rows = synopsis(method, RowWindow(w), sem), []
    for row in stream(rnd, 400):
        state.offer(row)
        rows = [*rows, row][-w:]
        if method == "buffered_segments" and state.buffer:
            continue
        anchors = state.anchors
        for newer, older in zip(anchors, anchors[1:], strict=False):
            held = {*newer.set.rows, *newer.candidates}
            for r in rows:
                if older.boundary < r[1] <= newer.boundary:
                    assert set(build(sorted(x for x in rows if x[1] >= r[1]), sem).rows) <= held
            assert len(newer.candidates) + len(older.candidates) >= state.bound or method == "segment_queue"


def test_two_sets_can_come_at_once():
    queue = synopsis("set_queue", RowWindow(10), MostProbableK(1))
    queue.offer((-2.0, 1, 0.4, 0))
    queue.offer((-1.0, 2, 0.9, 0))
    assert len(queue.sets) == 2


class BestThree:
    """Stub: the compact set is exactly the three best rows."""

    k, name = 1, "stub"

    def walk(self):
        class Count:
            d, cells = 0, 0

            def push(self, p):
                self.d += 1
                return self.d == 3

        return Count()

    def empty_suffices(self):
        return False

    def answer(self, rows):
        return []


def test_segment_trace():
    state = SegmentQueue(RowWindow(8), BestThree())
    state.bound = 3
    for i, score in enumerate([8, 7, 9, 2, 3, 5, 6, 1], 1):
        state.offer((-float(score), i, 0.5, 0))
    assert {-r[0] for r in state.current().rows} == {9, 8, 7}
    state.offer((-4.0, 9, 0.5, 0))
    assert {-r[0] for r in state.current().rows} == {9, 7, 6}
    assert state.bound == 3


def test_states_survive_storage():
    rnd = random.Random(8)
    rows = list(stream(rnd, 120))
    for method in METHODS:
        sem, window = MostProbableK(2), RowWindow(30)
        straight, stored = synopsis(method, window, sem), synopsis(method, window, sem)
        for row in rows:
            straight.offer(row)
            stored.offer(row)
            stored, last = load(dump(stored, row[1]), method, window, sem)
            assert last == row[1]
            assert stored.answer() == straight.answer()


def test_space_grows_as_theory_says():
    rnd, sem = random.Random(1), MostProbableK(3)
    space = {}
    for w in (100, 800):
        for m in ("full_window", "set_queue", "delta_queue", "segment_queue", "buffered_segments"):
            state, seen = synopsis(m, RowWindow(w), sem), []
            for i in range(1, 2 * w + 1):
                state.offer((-rnd.random(), i, rnd.random() or 0.5, 0))
                if i > w and i % 10 == 0:
                    seen.append(state.metrics()["rows_stored"])
            space[m, w] = sum(seen) / len(seen)
    assert space["full_window", 800] == 8 * space["full_window", 100]
    for m in ("delta_queue", "segment_queue", "buffered_segments"):
        assert space[m, 800] < 3 * space[m, 100]
        assert space[m, 800] < space["full_window", 800] / 4
    assert space["delta_queue", 800] < space["set_queue", 800]


def test_compact_set_of_nothing():
    assert CompactSet((), False, 0).oldest == -1
