"""Worked examples, laws of the count profile, and answers against enumeration of all worlds."""

from itertools import product

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from worldtop.compact import build, insert, merge
from worldtop.functions.profile import inclusion_np, profile_np
from worldtop.semantics import MostProbableK, MostProbableVector, ThresholdK, WinnerPerRank, semantics

FOUR = sorted([(-5.0, 1, 0.8, 0), (-6.0, 2, 0.5, 0), (-8.0, 3, 0.4, 0), (-2.0, 4, 0.4, 0)])
NAMES = ("member", "threshold", "rank_winner", "vector")


def worlds(rows):
    for there in product((False, True), repeat=len(rows)):
        weight = np.prod([r[2] if x else 1 - r[2] for r, x in zip(rows, there, strict=True)])
        yield [r for r, x in zip(rows, there, strict=True) if x], weight


def test_four_readings():
    found = {-r[0]: round(p, 9) for _, r, p in MostProbableK(2).answer(FOUR)}
    assert found == {5.0: 0.64, 6.0: 0.5}
    assert {-r[0]: round(p, 9) for _, r, p in ThresholdK(2, 0.3).answer(FOUR)} == {5.0: 0.64, 6.0: 0.5, 8.0: 0.4}
    assert [(-r[0], round(p, 9)) for _, r, p in WinnerPerRank(2).answer(FOUR)] == [(8.0, 0.4), (5.0, 0.4)]
    assert [(-r[0], round(p, 9)) for _, r, p in MostProbableVector(2).answer(FOUR)] == [(6.0, 0.24), (5.0, 0.24)]
    assert [-r[0] for r in build(FOUR, MostProbableK(2)).rows] == [8.0, 6.0, 5.0]
    assert len(build(FOUR, ThresholdK(2, 0.3)).rows) == 4
    assert np.allclose(profile_np(np.array([0.4, 0.5, 0.8]), 2)[3], [0.06, 0.34])
    assert sum(1 for _ in worlds(FOUR)) == 16
    assert round(sum(w for _, w in worlds(FOUR)), 12) == 1
    assert round(next(w for rows, w in worlds(FOUR) if [-r[0] for r in rows] == [6.0, 5.0]), 9) == 0.144


probabilities = st.lists(st.floats(0.01, 1.0), min_size=1, max_size=9)


def ranked(probs):
    return [(float(i), 100 - i, p, 0) for i, p in enumerate(probs)]


@settings(max_examples=60, deadline=None)
@given(probabilities, st.integers(1, 3))
def test_answers_are_those_of_all_worlds(probs, k):
    rows = ranked(probs)
    inside, at, vectors = dict.fromkeys(rows, 0.0), {}, {}
    for world, weight in worlds(rows):
        for i, r in enumerate(world[:k]):
            inside[r] += weight
            at[i, r] = at.get((i, r), 0) + weight
        if len(world) >= k:
            vectors[tuple(world[:k])] = vectors.get(tuple(world[:k]), 0) + weight
    assert np.allclose([p for _, _, p in MostProbableK(k).answer(rows)], sorted(inside.values(), reverse=True)[:k])
    assert np.allclose(inclusion_np(np.array(probs), k), [inside[r] for r in rows])
    for j, row, p in WinnerPerRank(k).answer(rows):
        assert np.isclose(p, max([0, *(w for (i, _), w in at.items() if i == j - 1)]), atol=1e-12)
        assert row is None or np.isclose(at[j - 1, row], p)
    best = MostProbableVector(k).answer(rows)
    if best:
        assert np.isclose(best[0][2], max(vectors.values()))


@settings(max_examples=150, deadline=None)
@given(probabilities, st.integers(1, 3), st.sampled_from(NAMES), st.data())
def test_compact_sets_suffice_and_maintain_themselves(probs, k, name, data):
    rows, sem = ranked(probs), semantics(name, k, 0.3)
    whole = build(rows, sem)
    if whole.admitted:
        a, b = sem.answer(list(whole.rows)), sem.answer(rows)
        assert [x[2] for x in a] == pytest.approx([x[2] for x in b])
        new = (data.draw(st.floats(-1, 10)), 500, data.draw(st.floats(0.01, 1.0)), 0)
        assert insert(whole, new, sem).rows == build(sorted([*rows, new]), sem).rows
    cut = data.draw(st.integers(0, len(rows)))
    left, right = build(rows[:cut:2] + rows[cut:], sem), build(rows[1:cut:2], sem)
    assert sem.answer(list(merge(left, right, sem).rows)) == sem.answer(list(whole.rows if whole.admitted else rows))


@settings(max_examples=100, deadline=None)
@given(st.lists(st.floats(0.01, 0.99), min_size=2, max_size=20))
def test_profile_laws(probs):
    k = 6
    cnt = profile_np(np.array(probs), k)
    assert (cnt.sum(axis=1) <= 1 + 1e-12).all()
    assert (np.diff(cnt.sum(axis=1)) <= 1e-12).all()
    assert (cnt[:, 1:-1] ** 2 + 1e-15 >= cnt[:, :-2] * cnt[:, 2:]).all()
    for older, newer in zip(cnt, cnt[1:], strict=False):
        assert (older[1:] * newer[:-1] <= older[:-1] * newer[1:] + 1e-15).all()
    peaks = cnt.argmax(axis=1)
    assert (np.diff(peaks) >= 0).all()


def test_edges():
    assert build([], MostProbableK(1)).rows == ()
    assert ThresholdK(2, 1.0).answer(FOUR) == []
    assert build(FOUR, ThresholdK(2, 1.0)).rows == ()
    assert MostProbableVector(5).answer(FOUR) == []
    assert WinnerPerRank(2).answer([FOUR[0]])[1] == (2, None, 0.0)
    assert [r[1] for _, r, _ in MostProbableK(2).answer([(0.0, 1, 1.0, 0), (0.0, 2, 1.0, 0), (0.0, 3, 1.0, 0)])] == [1, 2]
    with pytest.raises(ValueError):
        ThresholdK(1, -0.1)
