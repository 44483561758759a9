"""Sliding-window synopses, by method name."""

from __future__ import annotations

from worldtop.model import Window
from worldtop.semantics import Semantics
from worldtop.synopsis.base import InsertOnly, Synopsis
from worldtop.synopsis.full_window import FullWindow, Recompute
from worldtop.synopsis.segments import BufferedSegments, SegmentQueue
from worldtop.synopsis.set_queue import DeltaQueue, SetQueue

METHODS: dict[str, type[Synopsis]] = {c.name: c for c in (Recompute, InsertOnly, FullWindow, SetQueue, DeltaQueue, SegmentQueue, BufferedSegments)}


def synopsis(method: str, window: Window, sem: Semantics) -> Synopsis:
    return METHODS[method](window, sem)
