"""Concurrent iterable union-find, instrumented, for workers that a scheduler interleaves.

Operations are generators: they yield after every access to shared memory, so a scheduler may
let other workers act in between. A set is a tree of parents with a set of worker marks at the
root and a cyclic list of members that still have work. Members leave the list lazily.
"""

from __future__ import annotations

from array import array
from collections import Counter
from collections.abc import Generator
from enum import Enum

LIVE, LOCKED, DEAD = 0, 1, 2  # state of a set, kept at its root
BUSY, HELD, DONE = 0, 1, 2  # state of a member in its list


class Claim(Enum):
    NEW = "new"
    FOUND = "found"
    DEAD = "dead"


Steps = Generator[None, None, object]


class IterableUF:
    """Nodes are added as they are met, so implicit graphs need no size in advance.

    locking='smaller_root' locks only the root that loses; 'both_roots' is the coarser early
    design. list_kind='double' unlinks finished members at once. With early_marks the worker
    marks are joined before the parent moves: a wrong order that tests must be able to catch.
    Packed records take 22 bytes a node and marks of 64 workers at most.
    """

    def __init__(self, n: int = 0, locking: str = "smaller_root", list_kind: str = "single", early_marks: bool = False, packed: bool = False):
        def column(kind: str) -> list[int] | array:
            return array(kind) if packed else []

        self.parent, self.next, self.prev, self.reported = (column("i") for _ in range(4))
        self.workers, self.uf, self.member = column("Q"), column("b"), column("b")
        self.locking, self.list_kind, self.early_marks = locking, list_kind, early_marks
        self.count: Counter[str] = Counter()
        for _ in range(n):
            self.add()

    def add(self) -> int:
        v = len(self.parent)
        for column, value in ((self.parent, v), (self.next, v), (self.prev, v), (self.workers, 0), (self.uf, LIVE), (self.member, BUSY)):
            column.append(value)
        return v

    def find(self, a: int) -> Steps:
        """Root of a's set; every node on the way skips to its grandparent."""
        self.count["find"] += 1
        while True:
            up = self.parent[a]
            yield
            if up == a:
                return a
            top = self.parent[up]
            yield
            if top != up and self.parent[a] == up:
                self.parent[a] = top
                yield
            a = top

    def same_set(self, a: int, b: int) -> Steps:
        """True if equal; False only if the first root was still a root when the second was known."""
        while True:
            ra = yield from self.find(a)
            rb = yield from self.find(b)
            if ra == rb:
                return True
            yield
            if self.parent[ra] == ra:
                return False
            self.count["same_set_retry"] += 1

    def is_dead(self, a: int) -> Steps:
        root = yield from self.find(a)
        return self.uf[root] == DEAD

    def claim(self, a: int, worker: int) -> Steps:
        """Mark a's set for the worker: NEW at the first mark, FOUND if it was there, else DEAD."""
        mark = 1 << worker
        root = yield from self.find(a)
        if self.uf[root] == DEAD:
            return Claim.DEAD
        yield
        if self.workers[root] & mark:
            return Claim.FOUND
        while True:
            self.workers[root] |= mark
            yield
            root = yield from self.find(root)
            if self.workers[root] & mark:
                return Claim.NEW
            self.count["mark_moved"] += 1

    def lock_root(self, a: int) -> Steps:
        """Lock a root that is live; False if it is no live root any more."""
        while self.uf[a] == LOCKED:
            self.count["lock_wait"] += 1
            yield
        if self.uf[a] == DEAD or self.parent[a] != a:
            self.count["cas_failed"] += 1
            return False
        self.uf[a] = LOCKED
        yield
        if self.parent[a] != a:
            self.uf[a] = LIVE
            return False
        return True

    def lock_member(self, a: int) -> Steps:
        """A busy member of a's list, locked; None if the list has none."""
        while True:
            b = yield from self.pick(a, retire=False)
            if b is None:
                return None
            yield
            if self.member[b] == BUSY:
                self.member[b] = HELD
                yield
                return b
            self.count["lock_wait"] += 1

    def unite(self, a: int, b: int) -> Steps:
        """Join two live sets; True if this call did it.

        The larger index stays root. The loser is locked first, then one busy member of each
        list; their successors swap, which makes one cycle of two; only then the parent moves,
        and the worker marks follow until the root they were added to stays a root.
        """
        self.count["unite"] += 1
        while True:
            ra = yield from self.find(a)
            rb = yield from self.find(b)
            if ra == rb or self.uf[ra] == DEAD or self.uf[rb] == DEAD:
                return False
            root, loser = max(ra, rb), min(ra, rb)
            if not (yield from self.lock_root(loser)):
                continue
            coarse = self.locking == "both_roots"
            if coarse and not (yield from self.lock_root(root)):
                self.uf[loser] = LIVE
                yield
                continue
            held_a = yield from self.lock_member(a)
            held_b = None if held_a is None else (yield from self.lock_member(b))
            if held_b is None:
                if held_a is not None:
                    self.member[held_a] = BUSY
                if coarse:
                    self.uf[root] = LIVE
                self.uf[loser] = LIVE
                yield
                return False
            first, second = self.next[held_a], self.next[held_b]
            self.next[held_a] = second
            yield
            self.next[held_b] = first
            self.prev[second], self.prev[first] = held_a, held_b
            yield
            if self.early_marks:
                self.workers[root] |= self.workers[loser]
                yield
            self.parent[loser] = root
            yield
            while not self.early_marks:
                self.workers[root] |= self.workers[loser]
                yield
                if self.parent[root] == root:
                    break
                root = yield from self.find(root)
            self.member[held_a] = self.member[held_b] = BUSY
            if coarse:
                self.uf[max(ra, rb)] = LIVE
            self.uf[loser] = LIVE
            yield
            return True

    def pick(self, a: int, retire: bool = True) -> Steps:
        """A busy member of a's set, or None; an empty list makes the set dead, reported once."""
        self.count["pick"] += 1
        while True:
            while self.member[a] == HELD:
                self.count["lock_wait"] += 1
                yield
                if not retire:
                    break
            if self.member[a] != DONE:
                return a
            yield
            b = self.next[a]
            self.count["list_hop"] += 1
            yield
            if a == b:
                if retire:
                    yield from self.retire(a)
                return None
            if self.member[b] != DONE:
                a = b
                continue
            c = self.next[b]
            yield
            if self.next[a] == b:
                self.next[a] = c  # two finished neighbours: skip the second
                yield
            a = c

    def retire(self, a: int) -> Steps:
        while True:
            root = yield from self.find(a)
            if self.uf[root] == LIVE:
                self.uf[root] = DEAD
                self.reported.append(root)
                yield
                return True
            if self.uf[root] == DEAD:
                return False
            self.count["lock_wait"] += 1
            yield

    def remove(self, a: int) -> Steps:
        """a has no work left; it stays in the list until its predecessor skips it."""
        while self.member[a] == HELD:
            self.count["lock_wait"] += 1
            yield
        if self.member[a] != DONE:
            self.member[a] = DONE
            yield
            if self.list_kind == "double" and self.next[a] != a:
                before, after = self.prev[a], self.next[a]
                if self.next[before] == a and self.member[before] != HELD:
                    self.next[before], self.prev[after] = after, before
                yield

    # The same operations when nobody else acts meanwhile: no lock is ever met, counts are equal.

    def find_now(self, a: int) -> int:
        self.count["find"] += 1
        parent = self.parent
        while (up := parent[a]) != a:
            top = parent[up]
            if top == up:
                return up
            parent[a] = a = top
        return a

    def same_set_now(self, a: int, b: int) -> bool:
        return self.find_now(a) == self.find_now(b)

    def claim_now(self, a: int, worker: int) -> Claim:
        root = self.find_now(a)
        if self.uf[root] == DEAD:
            return Claim.DEAD
        if self.workers[root] >> worker & 1:
            return Claim.FOUND
        self.workers[root] |= 1 << worker
        self.count["find"] += 1
        return Claim.NEW

    def pick_now(self, a: int, retire: bool = True) -> int | None:
        self.count["pick"] += 1
        member, following = self.member, self.next
        while member[a] == DONE:
            b = following[a]
            self.count["list_hop"] += 1
            if a == b:
                if retire and self.uf[root := self.find_now(a)] != DEAD:
                    self.uf[root] = DEAD
                    self.reported.append(root)
                return None
            if member[b] == DONE:
                following[a] = b = following[b]
            a = b
        return a

    def unite_now(self, a: int, b: int) -> bool:
        self.count["unite"] += 1
        ra, rb = self.find_now(a), self.find_now(b)
        if ra == rb or self.uf[ra] == DEAD or self.uf[rb] == DEAD:
            return False
        held_a = self.pick_now(a, retire=False)
        held_b = None if held_a is None else self.pick_now(b, retire=False)
        if held_b is None:
            return False
        root, loser = max(ra, rb), min(ra, rb)
        first, second = self.next[held_a], self.next[held_b]
        self.next[held_a], self.next[held_b] = second, first
        self.prev[second], self.prev[first] = held_a, held_b
        self.parent[loser] = root
        self.workers[root] |= self.workers[loser]
        return True

    def remove_now(self, a: int) -> None:
        if self.member[a] != DONE:
            self.member[a] = DONE
            if self.list_kind == "double" and self.next[a] != a:
                before, after = self.prev[a], self.next[a]
                if self.next[before] == a:
                    self.next[before], self.prev[after] = after, before

    def busy_members(self, a: int) -> set[int]:
        """Members that the list leads to from `a`; for checks only, no other worker acts meanwhile."""
        seen, order = set(), []
        while a not in seen:
            seen.add(a)
            order.append(a)
            a = self.next[a]
        cycle = order[order.index(a) :]
        return {v for v in cycle if self.member[v] != DONE}

    def root(self, a: int) -> int:
        while self.parent[a] != a:
            a = self.parent[a]
        return a

    def dump(self) -> list[dict]:
        """Node records as rows."""
        names = {LIVE: "LIVE", LOCKED: "LOCK", DEAD: "DEAD"}
        lists = {BUSY: "BUSY", HELD: "LOCK", DONE: "DONE"}
        return [
            {
                "node": v, "parent": self.parent[v], "next": self.next[v],
                "workers": [p for p in range(self.workers[v].bit_length()) if self.workers[v] >> p & 1],
                "uf_status": names[self.uf[v]], "list_status": lists[self.member[v]],
            }
            for v in range(len(self.parent))
        ]


def at_once(steps: Steps) -> object:
    """Run an operation to its end without anybody else acting."""
    while True:
        try:
            next(steps)
        except StopIteration as stop:
            return stop.value
