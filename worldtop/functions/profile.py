"""Count profiles: the chance that exactly j of the best-ranked rows exist, for j < k."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def profile_np(probs: np.ndarray, k: int) -> np.ndarray:
    """Profiles of all rank prefixes, [prefix length, j]."""
    out = np.zeros((len(probs) + 1, k))
    out[0, 0] = 1.0
    for i, p in enumerate(probs):
        out[i + 1] = out[i] * (1 - p)
        out[i + 1, 1:] += out[i, :-1] * p
    return out


def inclusion_np(probs: np.ndarray, k: int) -> np.ndarray:
    """Chance of each row, given in rank order, to be among the k best that exist."""
    probs = np.asarray(probs, float)
    return probs * profile_np(probs, k)[:-1].sum(axis=1)


def start(k: int) -> Column:
    """Profile of the empty prefix."""
    return F.array(F.lit(1.0), *[F.lit(0.0)] * (k - 1)).cast("array<double>")


def push(profile: Column, prob: Column, k: int) -> Column:
    """Profile after one more row of probability prob."""
    shifted = F.concat(F.array(F.lit(0.0)), F.slice(profile, 1, k - 1)) if k > 1 else F.array(F.lit(0.0))
    return F.zip_with(profile, shifted, lambda same, fewer: same * (1 - prob) + fewer * prob)


def room(profile: Column) -> Column:
    """Chance that fewer than k rows of the prefix exist."""
    return F.aggregate(profile, F.lit(0.0), lambda a, x: a + x)


def profile_expr(probs: Column, k: int) -> Column:
    """Profile of a whole array of probabilities in rank order."""
    return F.aggregate(probs, start(k), lambda cnt, p: push(cnt, p, k))


def prefixes_expr(probs: Column, k: int) -> Column:
    """Profiles of all proper prefixes of an array of probabilities, the empty one first."""
    first = F.struct(start(k).alias("cnt"), F.array().cast("array<array<double>>").alias("all"))
    return F.aggregate(
        probs,
        first,
        lambda acc, p: F.struct(push(acc["cnt"], p, k).alias("cnt"), F.concat(acc["all"], F.array(acc["cnt"])).alias("all")),
        lambda acc: acc["all"],
    )
