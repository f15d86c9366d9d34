"""Set-based depth-first search: cycles collapse at once into disjoint sets of vertices."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field

from graphscc.kernels.arrays import Adjacency


@dataclass
class SetBasedRun:
    """Sets in finishing order and the number of disjoint-set operations."""

    labels: list[int]
    reported: list[int] = field(default_factory=list)
    unites: int = 0
    finds: int = 0
    pending_edges: int = 0


def set_based(
    graph: Adjacency, roots: Iterable[int] | None = None, track_visited: bool = True, store: str = "vertices", debug: bool = False
) -> SetBasedRun:
    """Component label of each vertex: the root of its final set, or -1 where no root leads.

    The auxiliary stack holds one representative of each unfinished set. An edge back into an
    unfinished set merges stack tops until both ends are in one set; a vertex that is still on
    top when its successors are exhausted finishes its set. Without `track_visited` a vertex
    counts as met once its set is finished or is on the stack. With store='edges' the
    out-edges of unfinished sets are counted as that older form would keep them. `debug`
    checks that the stack represents every unfinished set exactly once.
    """
    n = graph.n
    parent = list(range(n))
    dead = [False] * n
    met = [False] * n
    live = [False] * n  # only consulted where met is not tracked
    held = [len(graph.post(v)) for v in range(n)] if store == "edges" else []  # out-edges of each set
    pending = 0
    stack: list[int] = []
    run = SetBasedRun([-1] * n)

    def find(v: int) -> int:
        run.finds += 1
        while parent[v] != v:
            parent[v] = parent[parent[v]]
            v = parent[v]
        return v

    def enter(v: int) -> list:
        nonlocal pending
        met[v] = live[v] = True
        stack.append(v)
        if store == "edges":
            pending += held[v]
            run.pending_edges = max(run.pending_edges, pending)
        return [v, graph.offsets[v]]

    for root in range(n) if roots is None else roots:
        if met[root]:
            continue
        path = [enter(root)]
        while path:
            v, at = path[-1]
            if at < graph.offsets[v + 1]:
                path[-1][1] += 1
                w = graph.targets[at]
                if dead[find(w)]:
                    continue
                if not (met[w] if track_visited else live[w]):
                    path.append(enter(w))
                    continue
                while find(v) != find(w):
                    gone = find(stack.pop())
                    kept = find(stack[-1])
                    if kept < gone:
                        kept, gone = gone, kept
                    parent[gone] = kept
                    run.unites += 1
                    if held:
                        held[kept] += held[gone]
                continue
            path.pop()
            if stack and stack[-1] == v:
                stack.pop()
                dead[find(v)] = True
                if held:
                    pending -= held[find(v)]
                run.reported.append(find(v))
            if debug:
                owners = {find(u) for u in range(n) if met[u] and not dead[find(u)]}
                if sorted(owners) != sorted(find(r) for r in stack):
                    raise AssertionError("the stack must represent each unfinished set once")
    for v in range(n):
        if met[v]:
            run.labels[v] = find(v)
    return run
