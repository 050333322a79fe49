"""Parameters of a run."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from tokenmesh.functions.eta import schedule

METHODS = (
    "token", "local_only", "server_avg", "single_node", "gossip_sync", "gossip_async", "gossip_single_link", "gossip_exact_avg", "gossip_repeated_mix", "walk_uniform",
)


@dataclass(frozen=True)
class Cfg:
    """One method on one network.

    ``slots`` is the horizon in milliseconds; a slot takes one. ``period`` is H, ``tokens`` is R, ``max_lag`` is E.
    """

    method: str = "token"
    nodes: int = 5
    slots: int = 48
    period: int = 10
    tokens: int = 1
    reps: int = 1
    seed: int = 7
    classes: int = 2
    lam: float | None = None  # None: one over the number of rows
    eta: str = "experiment"
    eta_params: tuple[tuple[str, float], ...] = ()
    parked: str = "fold_each_slot"  # or fold_on_release
    routing: str = "depth_first"  # or any_neighbour
    start: str = "random"  # or spread
    lag: str = "none"  # or constant, uniform, straggler
    max_lag: int = 0
    graph: str = "random"
    link_prob: float = 0.3
    max_mean_ms: float = 10.0
    connect: str = "redraw"  # or repair
    every: int = 0  # slots between checkpoints; 0: only at the end
    average_period: int = 20
    mixes: int = 3
    mixing: str = "metropolis"  # or uniform, size_weighted
    link_merge: str = "mean"  # or replace
    quorum: str = "all"  # or majority, one
    blocking: bool = False
    clock: str = "aligned"  # or offset

    def __post_init__(self):
        if self.method not in METHODS:
            raise ValueError(f"no method is called {self.method}")
        if self.nodes < 1 or self.slots < 1 or self.period < 1 or self.tokens < 1:
            raise ValueError("nodes, slots, period and tokens must be at least 1")

    @property
    def step(self) -> Callable:
        return schedule(self.eta, **dict(self.eta_params))

    @property
    def average_offset(self) -> float:
        """The offset in quadratic averaging weights: the theory's, or the same form's for 1/(10 + t/1000)."""
        return dict(self.eta_params).get("a", 10_000.0)

    def but(self, **changes) -> Cfg:
        return replace(self, **changes)
