"""Low-link depth-first search: the classic sequential linear-time method, without recursion."""

from __future__ import annotations

from collections.abc import Callable, Hashable, Iterable

from graphscc.kernels.arrays import Adjacency


def low_link(graph: Adjacency, roots: Iterable[int] | None = None) -> list[int]:
    """Component number of each vertex (-1 if no root reaches it), in finishing order."""
    found = low_link_search(graph.post, range(graph.n) if roots is None else roots)
    labels = [-1] * graph.n
    for number, members in enumerate(found):
        for v in members:
            labels[v] = number
    return labels


def low_link_search(post: Callable[[Hashable], Iterable], roots: Iterable, until: Callable | None = None) -> list[list]:
    """Components in finishing order, successors asked for on the fly.

    Ends early once `until(component)` is true. A vertex's index also serves as its low link
    while it is on the path; finished vertices get an index above all others.
    """
    done = float("inf")
    low: dict = {}
    stack: list = []
    out: list[list] = []
    for root in roots:
        if root in low:
            continue
        low[root] = len(low)
        stack.append(root)
        path = [(root, low[root], iter(post(root)))]
        while path:
            v, index, rest = path[-1]
            for w in rest:
                seen = low.get(w)
                if seen is None:
                    low[w] = len(low)
                    stack.append(w)
                    path.append((w, low[w], iter(post(w))))
                    break
                if seen < low[v]:
                    low[v] = seen
            else:
                path.pop()
                if low[v] == index:
                    members = []
                    while True:
                        w = stack.pop()
                        low[w] = done
                        members.append(w)
                        if w == v:
                            break
                    out.append(members)
                    if until is not None and until(members):
                        return out
                elif path and low[v] < low[path[-1][0]]:
                    low[path[-1][0]] = low[v]
    return out
