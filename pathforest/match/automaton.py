"""Navigation: one automaton over tags in document order, one state a prefix-tree node.

A state is fresh below the element that reached it, and lingers deeper down if it has
descendant edges. Child edges fire from fresh states only. All transitions of an
opening tag are found before anything is pushed, so no element is its own ancestor.
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np

from pathforest.index.events import END, START, TEXT, Event
from pathforest.match.stacks import Sink, Stacks, Work
from pathforest.query.paths import ELEMENT, VALUE
from pathforest.query.prefix import ROOT, PrefixTree

Key = tuple[str, str]
#: Modes whose rows hold end numbers.
POSITIONED = ("matches", "deferred", "first_match", "last_nodes")


class Automaton:
    """Transition tables of a prefix tree: for each state, by key, over child and over descendant edges."""

    def __init__(self, tree: PrefixTree):
        self.tree = tree
        n = len(tree)
        self.child: list[dict[Key, list[int]]] = [{} for _ in range(n)]
        self.descendant: list[dict[Key, list[int]]] = [{} for _ in range(n)]
        for node in range(1, n):
            step = tree.step[node]
            table = self.child if tree.is_child(node) else self.descendant
            table[tree.parent[node]].setdefault((step.kind, step.label), []).append(node)
        self.lingers = [bool(t) for t in self.descendant]
        self.inner = [bool(c) for c in tree.children]
        self.stacks = Stacks(tree)  # empty between documents, which run one after the other


def compile_automaton(tree: PrefixTree) -> Automaton:
    return Automaton(tree)


def close_numbers(events: list[Event]) -> list[int]:
    """End number of the node whose start number is the place in the list."""
    ends, open_ = [0] * (len(events) + 1), []
    for number, (kind, _) in enumerate(events, 1):
        if kind == START:
            open_.append(number)
        elif kind == END:
            ends[open_.pop()] = number
        else:
            ends[number] = number
    return ends


class Run:
    """The run-time stack of one document; fed by :meth:`open` and :meth:`close`."""

    def __init__(self, automaton: Automaton, mode: str, work: Work | None = None, limit: int | None = None, low: int = 0, stacks: Stacks | None = None):
        self.automaton = automaton
        self.stacks = stacks or Stacks(automaton.tree)
        self.work = work or Work()
        self.sink = Sink(automaton.tree, self.stacks, mode, self.work, limit, low)
        self.frames: list[tuple[list[int], frozenset[int], list[int]]] = [([ROOT], frozenset(), [])]

    def active(self) -> set[int]:
        return {*self.frames[-1][0], *self.frames[-1][1]}

    def open(self, kind: str, label: str, l: int, r: int) -> None:  # noqa: E741
        a, stacks, work = self.automaton, self.stacks, self.work
        fresh, lingering, _ = self.frames[-1]
        key, reached = (kind, label), []
        for s in fresh:
            reached += a.child[s].get(key, ())
            if s not in lingering:
                reached += a.descendant[s].get(key, ())
        for s in lingering:
            reached += a.descendant[s].get(key, ())
        work.elements += 1
        work.read += 1
        work.transitions += len(fresh) + len(lingering)
        d = len(self.frames)
        pointers = [stacks.size(a.tree.parent[n]) for n in reached]
        pushed = []
        for node, pointer in zip(reached, pointers, strict=True):
            if a.tree.accepts[node]:
                self.sink.accept(node, (l, r, d), pointer)
        for node, pointer in zip(reached, pointers, strict=True):
            if a.inner[node]:
                stacks.push(node, (l, r, d), pointer)
                pushed.append(node)
        work.pushes += len(pushed)
        more = [s for s in fresh if a.lingers[s] and s not in lingering]
        self.frames.append((reached, lingering.union(more) if more else lingering, pushed))
        work.peak_states = max(work.peak_states, len(reached) + len(self.frames[-1][1]))
        work.peak_depth = max(work.peak_depth, d)

    def close(self) -> None:
        for node in self.frames.pop()[2]:
            self.stacks.pop(node)

    def finish(self) -> Sink:
        """Close what is still open, as after an early end."""
        while len(self.frames) > 1:
            self.close()
        return self.sink


def run_document(automaton: Automaton, events: list[Event], mode: str, work: Work | None = None, limit: int | None = None, low: int = 0) -> Sink:
    """All events of one document; end numbers are known from a first pass where matches need them."""
    run = Run(automaton, mode, work, limit, low, automaton.stacks)
    ends = close_numbers(events) if mode in POSITIONED else None
    for number, (kind, label) in enumerate(events, 1):
        if kind == START:
            run.open(ELEMENT, label, number, ends[number] if ends else 0)
            if run.sink.satisfied:
                break
        elif kind == TEXT:
            run.open(VALUE, label, number, number)
            run.close()
        else:
            run.close()
    return run.finish()


def run_nodes(automaton: Automaton, nodes: Iterable[tuple], mode: str, work: Work | None = None, limit: int | None = None, low: int = 0) -> Sink:
    """Positioned nodes ``(l, r, label, kind)`` of one document or fragment, each with all its ancestors."""
    run, open_ends = Run(automaton, mode, work, limit, low, automaton.stacks), []
    for l, r, label, kind in sorted(nodes):  # noqa: E741
        while open_ends and open_ends[-1] < l:
            open_ends.pop()
            run.close()
        run.open(kind, label, l, r)
        open_ends.append(r)
        if run.sink.satisfied:
            break
    return run.finish()


class Navigation:
    """Counts of matches over many nodes at once, depth by depth; every node is read.

    What an element hands down is a setting: of each state how many partial matches end in the element itself (for child edges)
    and how many in it or above (for descendant edges). It follows from the parent's setting and the tag, so settings are
    numbered as they first occur, a table leads from one to the next, and how often each occurs counts the matches.
    """

    def __init__(self, automaton: Automaton):
        self.automaton = automaton
        self.code_of = {key: i for i, key in enumerate(automaton.tree.keys(), 1)}  # code 0: a tag that no query mentions
        self.keys: list[Key | None] = [None, *self.code_of]
        self.settings: dict[tuple, int] = {}
        self.held: list[tuple] = []
        self.met: list[int] = []
        self.table = np.full((16, len(self.keys)), -1, np.int64)
        top = ((ROOT, 1),)
        self.start = self._number((top, top, ()))

    def _number(self, setting: tuple) -> int:
        number = self.settings.setdefault(setting, len(self.held))
        if number == len(self.held):
            self.held.append(setting)
            self.met.append(0)
            if number == len(self.table):
                self.table = np.concatenate((self.table, np.full_like(self.table, -1)))
        return number

    def _follow(self, number: int, code: int) -> int:
        a, key = self.automaton, self.keys[code]
        fresh, below, _ = self.held[number]
        reached = [(n, c) for s, c in fresh for n in a.child[s].get(key, ())] + [(n, c) for s, c in below for n in a.descendant[s].get(key, ())]
        total = dict(below)
        for n, c in reached:
            if a.lingers[n]:
                total[n] = total.get(n, 0) + c
        own = tuple(sorted((n, c) for n, c in reached if a.child[n]))
        return self._number((own, tuple(sorted(total.items())), tuple(sorted((n, c) for n, c in reached if a.tree.accepts[n]))))

    def _step(self, above: np.ndarray, codes: np.ndarray) -> np.ndarray:
        found = self.table[above, codes]
        unknown = np.flatnonzero(found < 0)
        if len(unknown):
            for pair in np.unique(above[unknown] * len(self.keys) + codes[unknown]).tolist():
                number, code = divmod(pair, len(self.keys))
                following = self._follow(number, code)
                self.table[number, code] = following
            found = self.table[above, codes]
        return found

    def read(self, depths: np.ndarray, codes: np.ndarray, low: int = 0) -> None:
        """Nodes of one document or fragment in document order, each with all its ancestors; matches that end in one of the first ``low`` do not count."""
        settings = np.empty(len(depths), np.int64)
        above = None
        for depth in range(1, int(depths.max(initial=0)) + 1):
            here = np.flatnonzero(depths == depth)
            up = np.full(len(here), self.start) if above is None else settings[above[above.searchsorted(here) - 1]]
            settings[here] = self._step(up, codes[here])
            above = here
        times = np.bincount(settings[low:], minlength=len(self.met))
        for number in np.flatnonzero(times).tolist():
            self.met[number] += int(times[number])

    def counts(self) -> dict[str, int]:
        out: dict[str, int] = {}
        for (_, _, accepted), times in zip(self.held, self.met, strict=True):
            for node, found in accepted if times else ():
                for q in self.automaton.tree.accepts[node]:
                    out[q] = out.get(q, 0) + found * times
        return out


def trace_automaton(automaton: Automaton, events: Iterable[Event]) -> list[tuple[str, list[int], list[tuple]]]:
    """After each start tag: its label, the active states, and the matches so far."""
    events = list(events)
    run, ends, rows = Run(automaton, "matches"), close_numbers(events), []
    for number, (kind, label) in enumerate(events, 1):
        if kind == START:
            run.open(ELEMENT, label, number, ends[number])
            rows.append((label, sorted(run.active()), list(run.sink.rows)))
        elif kind == END:
            run.close()
    return rows
