"""Parameters of a push run."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class PushConfig:
    """alpha: share settled at a node; eps: threshold per unit of (weighted) degree.

    schedule: 'synchronous' (the frontier is frozen when popped) or 'local_first'
    (nodes of the home shard push before the frozen rest). threshold: 'weighted',
    'count' or 'absolute'. dangling: 'drop', 'self' or 'source'. fetch: 'compress'
    (arrays), 'batch' (a row an arc), 'overlap' (local and remote branches of one job)
    or 'single' (one node a request, toy graphs). A frontier of at most
    small_frontier_rows rows is broadcast instead of shuffled (0: never). A graph within
    kernel_budget_bytes is broadcast whole to the kernel engine, a larger one pushed by its shards.
    """

    alpha: float = 0.462
    eps: float = 1e-6
    schedule: str = "synchronous"
    threshold: str = "weighted"
    dangling: str = "drop"
    fetch: str = "compress"
    max_supersteps: int = 200
    max_rows_per_wave: int = 200_000_000
    kernel_budget_bytes: int = 512 * 1024 * 1024
    small_frontier_rows: int = 1000

    def __post_init__(self):
        if not 0 < self.alpha < 1:
            raise ValueError("alpha must lie between 0 and 1")
        if self.eps <= 0:
            raise ValueError("eps must be positive")
        for name, allowed in (("schedule", ("synchronous", "local_first")), ("threshold", ("weighted", "count", "absolute")), ("dangling", ("drop", "self", "source")), ("fetch", ("single", "batch", "compress", "overlap"))):
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} must be one of {allowed}")
