"""Settings of a decomposition."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class SccConfig:
    """How `scc` works on an explicit graph.

    worker_edges: edges that a local worker's block may hold on average.
    least_blocks: blocks that a graph is cut into at least, however few its edges are; once the
    live graph has shrunk to the size of one such block, one worker settles the rest.
    finish_edges: live edges at which one task ends the job at once, for graphs too small to share.
    task_edges: edges that a method in one task accepts.
    delta: share of live edges that workers must settle in a round, else walks and pivots follow.
    walk_degree: edges a vertex up to which random walks are worth their steps.
    link: 'size' hangs lighter sets onto the heaviest, 'index' onto the least id.
    """

    worker_edges: int = 2_000_000
    least_blocks: int = 16
    finish_edges: int = 200_000
    task_edges: int = 100_000_000
    trim_steps: int = 3
    trim_sources: bool = True
    local_workers: bool = True
    random_walks: bool = True
    chain_retire: bool = True
    pivot_closure: bool = True
    pivot_mode: str = "colour"
    priority: str = "random"
    retire_pivots: bool = True
    delta: float = 0.1
    walk_degree: float = 1.5
    link: str = "index"
    max_rounds: int = 200
    seed: int = 17

    def __post_init__(self) -> None:
        for name, allowed in (("pivot_mode", ("colour", "single")), ("priority", ("weight", "random")), ("link", ("size", "index"))):
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} must be one of {allowed}")
