"""Stacks of partial matches, shared by all kernels, so that times compare methods and not code.

A stack belongs to a prefix-tree node. Its entries lie on one root-to-leaf path; each points at
how much of the parent's stack it may combine with. The entries of a chain of stacks
encode every partial match in space linear in the entries.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np

from pathforest.query.prefix import ROOT, PrefixTree

Position = tuple[int, int, int]


@dataclass
class Work:
    """Machine-independent work of one document."""

    elements: int = 0
    read: int = 0
    skipped: int = 0
    pushes: int = 0
    transitions: int = 0
    queue_moves: int = 0
    peak_states: int = 0
    peak_depth: int = 0
    matches: int = 0

    def row(self, method: str, doc_id: int) -> tuple:
        return (method, doc_id, self.elements, self.read, self.skipped, self.pushes, self.transitions, self.queue_moves, self.peak_states, self.peak_depth, self.matches)


class Stacks:
    """One stack a node: positions, pointers and running counts of encoded partial matches."""

    def __init__(self, tree: PrefixTree):
        n = len(tree)
        self.parent = tree.parent
        self.child_edge = [False] + [tree.is_child(i) for i in range(1, n)]
        self.at: list[list[Position]] = [[] for _ in range(n)]
        self.pointer: list[list[int]] = [[] for _ in range(n)]
        self.sums: list[list[int]] = [[] for _ in range(n)]

    def size(self, node: int) -> int:
        return 1 if node == ROOT else len(self.at[node])

    def count(self, node: int, d: int, pointer: int) -> int:
        """Partial matches that end in an element of depth ``d`` with this pointer."""
        parent = self.parent[node]
        if parent == ROOT:
            return 1 if not self.child_edge[node] or d == 1 else 0
        if not pointer:
            return 0
        sums = self.sums[parent]
        if not self.child_edge[node]:
            return sums[pointer - 1]
        # depths grow along a stack, so only the nearest entry below the pointer can be the parent
        for i in range(pointer - 1, -1, -1):
            depth = self.at[parent][i][2]
            if depth == d - 1:
                return sums[i] - (sums[i - 1] if i else 0)
            if depth < d - 1:
                break
        return 0

    def push(self, node: int, position: Position, pointer: int) -> int:
        """Push an entry; returns how many partial matches end in it."""
        found = self.count(node, position[2], pointer)
        sums = self.sums[node]
        sums.append((sums[-1] if sums else 0) + found)
        self.at[node].append(position)
        self.pointer[node].append(pointer)
        return found

    def pop(self, node: int) -> None:
        self.at[node].pop()
        self.pointer[node].pop()
        self.sums[node].pop()

    def clean(self, node: int, l: int) -> None:  # noqa: E741
        """Drop entries that end before ``l``."""
        at = self.at[node]
        while at and at[-1][1] < l:
            self.pop(node)

    def clear(self, nodes: Iterable[int]) -> None:
        """Empty the stacks of ``nodes``, before the next document."""
        for node in nodes:
            self.at[node].clear()
            self.pointer[node].clear()
            self.sums[node].clear()

    def expand(self, node: int, position: Position, pointer: int) -> Iterator[tuple[Position, ...]]:
        """Every match that ends in ``position`` at ``node``."""
        parent = self.parent[node]
        d = position[2]
        if parent == ROOT:
            if not self.child_edge[node] or d == 1:
                yield (position,)
            return
        child = self.child_edge[node]
        for i in range(pointer):
            above = self.at[parent][i]
            if not child or above[2] == d - 1:
                for head in self.expand(parent, above, self.pointer[parent][i]):
                    yield (*head, position)


#: Matches of one node, and of all, that a sink of mode ``deferred`` holds as rows; others are expanded later, as arrays.
FEW, HELD = 32, 4096
#: Matches that are expanded to arrays at once.
PIECE = 1 << 16


class Deferred:
    """All matches that end in one node, still encoded: what the stacks of its chain held when it was met.

    Its size follows the height of the document, not the number of matches.
    """

    def __init__(self, stacks: Stacks, node: int, position: Position, pointer: int, names: list[str]):
        self.names, self.position = names, position
        chain, child, at = [], [stacks.child_edge[node]], stacks.parent[node]
        while at != ROOT:
            chain.append(at)
            child.append(stacks.child_edge[at])
            at = stacks.parent[at]
        chain.reverse()
        self.child = child[::-1]  # whether the edge above each step is a child edge
        self.at, self.pointer, self.counts = [], [], []
        size = pointer
        for n in reversed(chain):
            self.at.insert(0, np.array(stacks.at[n][:size], np.int64).reshape(-1, 3))
            self.pointer.insert(0, np.array(stacks.pointer[n][:size], np.int64))
            self.counts.insert(0, np.diff(np.array(stacks.sums[n][:size], np.int64), prepend=0))
            size = int(self.pointer[0].max(initial=0)) if stacks.parent[n] != ROOT else 0

    def pieces(self) -> Iterator[np.ndarray]:
        """Matches as ``[match, step, (l, r, d)]``, about ``PIECE`` at a time."""
        last = np.array(self.position, np.int64)
        if not self.at:
            yield last[None, None, :]
            return
        above = len(self.at) - 1
        first = np.flatnonzero((self.at[above][:, 2] == last[2] - 1) | (not self.child[-1]))
        for picked in self._grow(above, [first]):
            steps = [a[p] for a, p in zip(self.at, picked, strict=True)]
            yield np.stack([*steps, np.broadcast_to(last, steps[0].shape)], axis=1)

    def _grow(self, level: int, picked: list[np.ndarray]) -> Iterator[list[np.ndarray]]:
        """Entries of every step for the partial matches that end in the first of ``picked``, at ``level``."""
        counts = self.counts[level][picked[0]]
        real = counts > 0
        if not real.all():
            picked, counts = [p[real] for p in picked], counts[real]
        if not len(counts):
            return
        total = counts.cumsum()
        if total[-1] > PIECE and len(counts) > 1:
            begin = 0
            while begin < len(counts):
                done = total[begin - 1] if begin else 0
                stop = max(begin + 1, int(total.searchsorted(done + PIECE, "right")))
                yield from self._grow(level, [p[begin:stop] for p in picked])
                begin = stop
            return
        if not level:
            yield picked
            return
        sizes = self.pointer[level][picked[0]]
        which = np.repeat(np.arange(len(sizes)), sizes)
        found = np.arange(len(which)) - np.repeat(sizes.cumsum() - sizes, sizes)
        if self.child[level]:
            fits = self.at[level - 1][found, 2] == self.at[level][picked[0][which], 2] - 1
            which, found = which[fits], found[fits]
        yield from self._grow(level - 1, [found, *[p[which] for p in picked]])


class Sink:
    """What leaves a kernel for one document, by output mode."""

    def __init__(self, tree: PrefixTree, stacks: Stacks, mode: str, work: Work, limit: int | None = None, low: int = 0):
        self.tree, self.stacks, self.mode, self.work, self.limit = tree, stacks, mode, work, limit
        self.low = low  # matches that end before it belong to an earlier fragment
        self.rows: list[tuple] = []
        self.deferred: list[Deferred] = []
        self.counts: dict[str, int] = {}
        self.seen: set[str] = set()

    def accept(self, node: int, position: Position, pointer: int) -> None:
        if position[0] < self.low:
            return
        names = self.tree.accepts[node]
        found = self.stacks.count(node, position[2], pointer)
        if not found:
            return
        self.work.matches += found * len(names)
        if self.limit is not None and self.work.matches > self.limit:
            raise OverflowError(f"more than {self.limit} matches in one document; ask for counts instead")
        if self.mode == "last_nodes":
            self.rows += [(q, (position,)) for q in names]
        elif self.mode == "deferred" and (found > FEW or len(self.rows) + found * len(names) > HELD):
            self.deferred.append(Deferred(self.stacks, node, position, pointer, names))
        elif self.mode in ("matches", "deferred"):
            for match in self.stacks.expand(node, position, pointer):
                self.rows += [(q, match) for q in names]
        elif self.mode == "first_match":
            fresh = [q for q in names if q not in self.seen]
            if fresh:
                match = next(self.stacks.expand(node, position, pointer))
                self.rows += [(q, match) for q in fresh]
                self.seen.update(fresh)
        elif self.mode == "counts":
            for q in names:
                self.counts[q] = self.counts.get(q, 0) + found
        elif self.mode == "matched_queries":
            self.seen.update(names)
            for q in names:
                self.counts[q] = 1

    @property
    def satisfied(self) -> bool:
        """Nothing more can come: each query of a which-queries mode has matched."""
        return self.mode in ("matched_queries", "first_match") and len(self.seen) == self.tree.query_count
