"""Which method to run, and the growth that theory bounds its cost by."""

from __future__ import annotations

import math


def expected_bound(k: int) -> int:
    """Usual size of the largest compact set: about 2k rows for uniform probabilities, with room."""
    return 2 * k + 6


def choose_method(w: int, k: int, h: int | None = None) -> str:
    """The whole window while it is smaller than the buffer that the segments would need; else buffered segments."""
    return "full_window" if w <= k * (h or expected_bound(k)) else "buffered_segments"


def bound(method: str, w: int, k: int, h: int) -> tuple[float, float]:
    """Space (rows and cells) and time for each row, up to constants, for rows in random order."""
    log = math.log2(max(2, w))
    return {
        "full_window": (w + k * h, k * h * h / w + log),
        "insert_only": (k * h, k * h),
        "set_queue": (h * h * log, k * h * h),
        "delta_queue": (h * (k + log), k * h * h),
        "segment_queue": (h * (k + log), k * h * log),
        "buffered_segments": (h * (k + log), k * h * h / w + log),
        "recompute": (w, k * w + w * log),
    }[method]
