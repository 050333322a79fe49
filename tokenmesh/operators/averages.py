"""Averages of a model over the slots, kept as running sums."""

from __future__ import annotations

import numpy as np

#: What is reported at a checkpoint: the last model and three weighted averages.
NAMES = ("last", "uniform", "linear", "quadratic")


def weights_at(t: int, offset: float) -> np.ndarray:
    """Weights of slot t in the uniform, linear and quadratic average."""
    return np.array([1.0, t + 1.0, (offset + t) ** 2])
