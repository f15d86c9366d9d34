"""Simulated workers that search one graph at random and share what they find.

share='partial': workers share unfinished components through the iterable union-find.
share='completed': each worker runs a low-link search and only finished components are shared.
share='none': workers know nothing of each other.
The schedule is drawn from a seed, so every run can be repeated. With atomicity='line' an
operation of the shared structure is one step, with 'step' every access to memory is. Roots are
like successors of a vertex above all: unless their order is fixed, every worker begins at another
place of it. Workers share which roots are dead, so none asks for each of them again.
With dense=True the roots are range(n), which holds every vertex, and what is kept of each is packed
into arrays; `post` then gives arrays of its own. The search is the same.
"""

from __future__ import annotations

import gc
import random
from array import array
from collections import Counter
from collections.abc import Callable, Generator, Hashable, Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np

from graphscc.kernels.iterable_uf import DEAD, Claim, IterableUF

SLOT_BYTES, RECORD_BYTES, STACK_BYTES = 8, 32, 8


@dataclass
class SimResult:
    """component of each met vertex (as its least member) and counters; of a dense graph an array of components."""

    component: dict[Hashable, Hashable] | np.ndarray
    count: Counter
    workers: int
    max_stacks: list[int] = field(default_factory=list)
    worker_steps: list[int] = field(default_factory=list)

    @property
    def unique(self) -> int:
        return len(self.component)

    @property
    def reexploration(self) -> float:
        """Explored vertices beyond the first time, per different vertex."""
        return self.count["explored"] / self.unique - 1 if self.unique else 0.0

    @property
    def bytes_per_vertex(self) -> float:
        held = (SLOT_BYTES + RECORD_BYTES) * self.unique + STACK_BYTES * sum(self.max_stacks)
        return held / self.unique if self.unique else 0.0

    def row(self) -> dict:
        names = ("explored", "find", "unite", "lock_wait", "cas_failed", "list_hop", "pick", "steps", "same_set_retry")
        share = (1 + self.reexploration) / self.workers
        return {
            "workers": self.workers, "vertices": self.unique, "reexploration": self.reexploration,
            "makespan": max(self.worker_steps, default=0), "share_per_worker": share, "bytes_per_vertex": self.bytes_per_vertex, **{n: int(self.count[n]) for n in names},
        }


class Simulation:
    def __init__(
        self, post: Callable[[Hashable], Iterable[Hashable]], roots: Iterable[Hashable], workers: int = 2, seed: int = 1,
        share: str = "partial", atomicity: str = "line", order: str = "random", check: bool = False, dense: bool = False, **uf_options,
    ):
        if workers < 1 or share not in ("partial", "completed", "none") or atomicity not in ("line", "step") or order not in ("random", "fixed", "rotate"):
            raise ValueError("unknown setting of the simulation")
        if dense and (share != "partial" or roots != range(len(roots))):
            raise ValueError("dense searches share partially and begin at all vertices")
        self.post, self.roots, self.p, self.seed = post, roots if dense else list(roots), workers, seed
        self.share, self.atomicity, self.order, self.check = share, atomicity, order, check
        self.dense = dense
        self.uf = IterableUF(packed=dense and workers <= 64, **uf_options)
        self.number: dict[Hashable, int] | array = array("i", [-1]) * len(self.roots) if dense else {}
        self.vertex: list[Hashable] | array = array("i") if dense else []
        self.count = self.uf.count
        self.max_stacks = [0] * workers
        self.finished: dict[Hashable, int] = {}
        self.sets: list[list[Hashable]] = []
        self.stacks: list[list[int]] = [[] for _ in range(workers)]
        self.dice = [random.Random(f"{seed}/{worker}") for worker in range(workers)]
        self.living = array("i", range(len(self.roots) + 1))  # of each root the next one that is not known to be dead, or one on the way

    def node(self, v: Hashable) -> int:
        found = self.number[v] if self.dense else self.number.get(v, -1)
        if found < 0:
            found = self.number[v] = self.uf.add()
            self.vertex.append(v)
        return found

    def successors(self, v: Hashable, worker: int) -> list[Hashable]:
        out = self.post(v) if self.dense else list(self.post(v))
        if self.order == "random":
            if len(out) > 1:
                self.dice[worker].shuffle(out)
        elif self.order == "rotate" and out:
            turn = worker % len(out)
            out = out[turn:] + out[:turn]
        return out

    def places(self, worker: int) -> Iterator[int]:
        """Places of the worker's roots in its order, without those known to be dead by then."""
        n, living = len(self.roots), self.living
        start = 0 if self.order == "fixed" else worker * n // self.p
        for at, end in ((start, n), (0, start)):
            while True:
                while living[at] != at:
                    living[at] = at = living[living[at]]
                if at >= end:
                    break
                yield at
                at += 1

    def line(self, worker: int) -> Generator:
        """The search of `partial` with whole operations of the shared structure as steps."""
        uf, stack, count, vertex, most = self.uf, self.stacks[worker], self.count, self.vertex, 0
        claim_now, pick_now, same_set_now, unite_now, remove_now = uf.claim_now, uf.pick_now, uf.same_set_now, uf.unite_now, uf.remove_now
        for at in self.places(worker):
            start = self.node(self.roots[at])
            claim = claim_now(start, worker)
            yield
            if claim is not Claim.NEW:
                self.living[at] = at + 1
                continue
            frames = [[start, None, None]]
            stack.append(start)
            while frames:
                if len(stack) > most:
                    most = self.max_stacks[worker] = len(stack)
                frame = frames[-1]
                if frame[1] is None:
                    busy = pick_now(frame[0])
                    yield
                    if busy is None:
                        if stack and stack[-1] == frame[0]:
                            stack.pop()
                        frames.pop()
                        if self.check:
                            self.check_dead(frame[0])
                        continue
                    frame[1:] = busy, iter(self.successors(vertex[busy], worker))
                    count["explored"] += 1
                    yield
                for s in frame[2]:
                    w = self.node(s)
                    claim = claim_now(w, worker)
                    yield
                    if claim is Claim.NEW:
                        frames.append([w, None, None])
                        stack.append(w)
                        break
                    if claim is Claim.FOUND:
                        while True:
                            same = same_set_now(frame[0], w)
                            yield
                            if same:
                                break
                            gone = stack.pop()
                            unite_now(gone, stack[-1])
                            yield
                else:
                    if self.check:
                        self.check_done(frame[1], worker)
                    remove_now(frame[1])
                    yield
                    frame[1] = None
            self.living[at] = at + 1

    def partial(self, worker: int) -> Generator:
        uf, stack = self.uf, self.stacks[worker]
        for at in self.places(worker):
            start = self.node(self.roots[at])
            claim = yield from uf.claim(start, worker)
            if claim is not Claim.NEW:
                self.living[at] = at + 1
                yield
                continue
            frames = [[start, None, [], 0]]
            stack.append(start)
            while frames:
                self.max_stacks[worker] = max(self.max_stacks[worker], len(stack))
                frame = frames[-1]
                if frame[1] is None:
                    busy = yield from uf.pick(frame[0])
                    if busy is None:
                        if stack and stack[-1] == frame[0]:
                            stack.pop()
                        frames.pop()
                        if self.check:
                            self.check_dead(frame[0])
                        continue
                    frame[1:] = [busy, self.successors(self.vertex[busy], worker), 0]
                    self.count["explored"] += 1
                    yield
                if frame[3] < len(frame[2]):
                    w = self.node(frame[2][frame[3]])
                    frame[3] += 1
                    claim = yield from uf.claim(w, worker)
                    if claim is Claim.NEW:
                        frames.append([w, None, [], 0])
                        stack.append(w)
                    elif claim is Claim.FOUND:
                        while not (yield from uf.same_set(frame[0], w)):
                            gone = stack.pop()
                            yield from uf.unite(gone, stack[-1])
                    continue
                if self.check:
                    self.check_done(frame[1], worker)
                yield from uf.remove(frame[1])
                frame[1] = None
            self.living[at] = at + 1
            yield

    def check_done(self, v: int, worker: int) -> None:
        """Before a vertex is finished, its successors are dead or in its own set."""
        for s in self.post(self.vertex[v]):
            w = self.number[s] if self.dense else self.number.get(s, -1)
            if w < 0 or not (self.uf.uf[self.uf.root(w)] == DEAD or self.uf.root(w) == self.uf.root(v)):
                raise AssertionError(f"{self.vertex[v]} is left while its successor {s} is unfinished")

    def check_dead(self, v: int) -> None:
        """What a finished call leaves behind is dead, and a dead set has finished members only."""
        root = self.uf.root(v)
        if self.uf.uf[root] != DEAD:
            raise AssertionError("a finished vertex must be in a dead set")
        if any(self.uf.member[u] != 2 for u in range(len(self.vertex)) if self.uf.root(u) == root):
            raise AssertionError("a dead set has a member with work left")

    def private(self, worker: int) -> Generator:
        """Low-link search with successors in random order; finished sets are skipped where shared."""
        shares = self.share == "completed"
        low: dict[Hashable, float] = {}  # where sets are shared only of vertices on the stack
        stack: list[Hashable] = []
        met = 0
        for at in self.places(worker):
            root = self.roots[at]
            if shares and root in self.finished:
                self.living[at] = at + 1
                continue
            if root in low:
                continue
            met += 1
            low[root] = met
            stack.append(root)
            self.count["explored"] += 1
            path = [(root, low[root], iter(self.successors(root, worker)))]
            while path:
                self.max_stacks[worker] = max(self.max_stacks[worker], len(stack))
                v, index, rest = path[-1]
                yield
                w = next(rest, None)
                if w is not None:
                    if shares and w in self.finished:
                        continue
                    if w not in low:
                        met += 1
                        low[w] = met
                        stack.append(w)
                        self.count["explored"] += 1
                        path.append((w, low[w], iter(self.successors(w, worker))))
                    elif low[w] < low[v]:
                        low[v] = low[w]
                    continue
                path.pop()
                if low[v] == index:
                    members = []
                    while not members or members[-1] != v:
                        members.append(stack.pop())
                        if shares:
                            del low[members[-1]]
                        else:
                            low[members[-1]] = float("inf")
                    if v not in self.finished:
                        self.count["unite"] += len(members) - 1
                        self.sets.append(members)
                        self.finished.update(dict.fromkeys(members, len(self.sets)))
                    else:
                        self.count["found_again"] += 1
                elif path and low[v] < low[path[-1][0]]:
                    low[path[-1][0]] = low[v]

    def run(self, limit: int = 50_000_000) -> SimResult:
        """Search to the end; a run in which no vertex is explored for `limit` steps does not end."""
        collects = gc.isenabled()
        gc.disable()  # a search makes no cycles of references, and looking for them takes a third of its time
        try:
            return self.searched(limit)
        finally:
            if collects:
                gc.enable()

    def searched(self, limit: int) -> SimResult:
        bits = random.Random(self.seed).getrandbits
        search = self.private if self.share != "partial" else self.line if self.atomicity == "line" else self.partial
        alive = [(p, search(p)) for p in range(self.p)]
        steps = [0] * self.p
        while alive:
            n = len(alive)
            width = n.bit_length()
            explored = self.count["explored"]
            try:
                for _ in range(limit + 1):
                    while (at := bits(width)) >= n:  # as randrange draws
                        pass
                    worker, moves = alive[at]
                    steps[worker] += 1
                    next(moves)
                else:
                    if self.count["explored"] == explored:
                        raise RuntimeError("the simulation does not end")
            except StopIteration:
                alive.pop(at)
        self.count["steps"] = sum(steps)
        if self.dense:
            return SimResult(self.dense_component(), self.count, self.p, self.max_stacks, steps)
        if self.share == "partial":
            groups: dict[int, list[Hashable]] = {}
            for v, number in self.number.items():
                groups.setdefault(self.uf.root(number), []).append(v)
            if len(self.uf.reported) != len(set(self.uf.reported)) or set(self.uf.reported) != set(groups):
                raise AssertionError("every component must be reported exactly once")
            sets = list(groups.values())
        else:
            sets = self.sets
        component = {v: least for members in sets for least in [min(members)] for v in members}
        return SimResult(component, self.count, self.p, self.max_stacks, steps)


    def dense_component(self) -> np.ndarray:
        root = np.array(self.uf.parent, dtype=np.int32)
        while not np.array_equal(up := root[root], root):
            root = up
        reported = np.sort(np.array(self.uf.reported, dtype=np.int32))
        if not np.array_equal(reported, np.flatnonzero(root == np.arange(len(root), dtype=np.int32))):
            raise AssertionError("every component must be reported exactly once")
        root = root[np.frombuffer(self.number, dtype=np.int32)]
        least = np.empty(len(root), dtype=np.int32)
        least[root[::-1]] = np.arange(len(root) - 1, -1, -1, dtype=np.int32)  # the last one stays, which is the least
        return least[root]


def shared_sim(post: Callable, roots: Iterable, workers: int = 2, seed: int = 1, limit: int = 50_000_000, **options) -> SimResult:
    return Simulation(post, roots, workers, seed, **options).run(limit)
