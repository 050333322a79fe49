"""Step sizes as functions of the slot: in Python, as a column, and conditions on them."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def schedule(name: str, **p: float) -> Callable:
    """``experiment``: 1/(10 + t/1000). ``theory``: 4/(mu (a + t)). ``constant``: c. Works on numbers, arrays and columns."""
    if name == "experiment":
        return lambda t: 1.0 / (10.0 + t / 1000.0)
    if name == "theory":
        return lambda t: 4.0 / (p["mu"] * (p["a"] + t))
    if name == "constant":
        return lambda t: t * 0.0 + p["c"]
    raise ValueError(f"no step size schedule is called {name}")


def theory_offset(smoothness: float, mu: float, period: int, lag: int) -> float:
    """The smallest whole offset a that the analysis allows."""
    return float(np.floor(max(16 * smoothness / mu, period + lag, 2)) + 1)


def experiment_col(t: Column) -> Column:
    return 1.0 / (F.lit(10.0) + t / 1000.0)


def ratio_ok(eta: Callable, slots: int, period: int, lag: int) -> bool:
    """Whether a step is never more than twice the one a period and a lag later."""
    t = np.arange(slots, dtype=float)
    return bool(np.all(eta(t) <= 2 * eta(t + period + lag) + 1e-15))


def small_from(eta: Callable, smoothness: float, slots: int) -> int | None:
    """The first slot from which every step is at most 1/(4 L), if any."""
    ok = eta(np.arange(slots, dtype=float)) <= 1 / (4 * smoothness)
    bad = np.flatnonzero(~ok)
    at = 0 if not len(bad) else int(bad[-1]) + 1
    return at if at < slots else None
