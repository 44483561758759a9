"""Synopses as plain values, so that stored state names no class of ours."""

from __future__ import annotations

import pickle
from collections import Counter, deque

from worldtop.compact import CompactSet
from worldtop.model import Window
from worldtop.semantics import Semantics
from worldtop.synopsis import Synopsis, synopsis
from worldtop.synopsis.base import Pool
from worldtop.synopsis.full_window import FullWindow
from worldtop.synopsis.segments import Anchor


def frozen(value):
    """A value of a synopsis's attributes as numbers, strings, tuples and lists."""
    if isinstance(value, CompactSet):
        return ("set", value.rows, value.admitted, value.cells)
    if isinstance(value, Anchor):
        return ("anchor", value.boundary, frozen(value.set), value.candidates)
    if isinstance(value, Pool):
        return ("pool", value.by_age, value.by_rank)
    if isinstance(value, deque):
        return ("deque", list(value))
    if isinstance(value, Counter):
        return ("counter", dict(value))
    if isinstance(value, FullWindow):
        return ("whole", {k: frozen(v) for k, v in vars(value).items() if k not in ("window", "sem")})
    if isinstance(value, list):
        return ("list", [frozen(x) for x in value])
    return ("plain", value)


def thawed(value):
    kind, *rest = value
    if kind == "set":
        return CompactSet(*rest)
    if kind == "anchor":
        return Anchor(rest[0], thawed(rest[1]), list(rest[2]))
    if kind == "pool":
        pool = Pool()
        pool.by_age, pool.by_rank = rest
        return pool
    if kind == "deque":
        return deque(rest[0])
    if kind == "counter":
        return Counter(rest[0])
    return [thawed(x) for x in rest[0]] if kind == "list" else rest[0]


def dump(state: Synopsis, last) -> bytes:
    fields = {k: frozen(v) for k, v in vars(state).items() if k not in ("window", "sem")}
    return pickle.dumps((fields, last))


def load(body: bytes, method: str, window: Window, sem: Semantics):
    """The synopsis and what was kept beside it."""
    fields, last = pickle.loads(body)
    return restored(synopsis(method, window, sem), fields), last


def restored(state: Synopsis, fields: dict) -> Synopsis:
    for k, v in fields.items():
        setattr(state, k, restored(FullWindow(state.window, state.sem), v[1]) if v[0] == "whole" else thawed(v))
    return state
