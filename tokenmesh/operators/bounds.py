"""Theory as numbers: deviation and variance bounds, one-step progress, rates and period choice, up to constants."""

from __future__ import annotations

import math


def deviation(nodes: int, rho: float, eta: float, period: int, lag: int, moment: float) -> float:
    """Bound of the weighted squared distance of node models from their virtual mean; ``moment`` bounds squared gradients."""
    return 64 * nodes * rho * eta**2 * (period + lag) ** 2 * moment


def variance(rho: float, sigma2: float) -> float:
    """Bound of the variance of the weighted mean gradient."""
    return rho * sigma2


def one_step(distance: float, gap: float, eta: float, mu: float, smooth: float, spread: float, noise: float) -> float:
    """Bound of the next squared distance of the virtual mean from the optimum, given its gap in loss and the nodes' spread."""
    return (1 - eta * mu) * distance + eta**2 * noise - eta / 2 * gap + 2 * eta * smooth * spread


def single_rate(slots: int, nodes: int, rho: float, period: int, lag: int, smooth: float, mu: float, moment: float, sigma2: float, start: float) -> dict[str, float]:
    """Terms of the single-token rate."""
    a = max(16 * smooth / mu, period + lag, 2)
    return {"start": mu * a**3 * start / slots**3, "noise": rho * sigma2 / (mu * slots), "deviation": smooth * nodes * rho * (period + lag) ** 2 * moment / (mu**2 * slots**2)}


def multi_rate(slots: int, nodes: int, tokens: int, rho: float, period: int, lag: int, excess: float, cover: float, hitting: float, smooth: float, mu: float, moment: float, sigma2: float, start: float) -> dict[str, float]:
    """Terms of the multi-token rate."""
    reach = period + tokens * (lag + excess)
    a = max(16 * smooth / mu, reach, 2)
    return {"start": mu * a**3 * start / slots**3, "noise": rho * sigma2 / (mu * slots), "deviation": smooth * (nodes + cover * tokens * hitting) * rho * reach**2 * moment / (mu**2 * (tokens * slots) ** 2)}


def suggest_period(slots: int, nodes: int, lag: int = 0, tokens: int = 1, cover: float = 1.0, hitting: float = 0.0, excess: float = 0.0, constant: float = 1.0) -> int:
    """The longest period that keeps the leading rate, at least 1."""
    if tokens == 1:
        return max(1, math.floor(constant * math.sqrt(slots / nodes) - lag))
    return max(1, math.floor(constant * math.sqrt(slots * tokens**2 / (nodes + cover * tokens * hitting)) - tokens * (lag + excess)))
