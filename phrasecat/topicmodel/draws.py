"""Random numbers that are functions of their keys."""

from __future__ import annotations

import numpy as np


def spread(x: np.ndarray) -> np.ndarray:
    """A fixed permutation of 64 bits."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
        x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
        return x ^ (x >> np.uint64(33))


def uniform(keys: np.ndarray, count: int) -> np.ndarray:
    """The count-th uniform number in (0, 1) of each key."""
    with np.errstate(over="ignore"):
        x = spread(keys + np.uint64(count) * np.uint64(0x9E3779B97F4A7C15))
    return ((x >> np.uint64(12)).astype(float) + 0.5) / 2.0**52
