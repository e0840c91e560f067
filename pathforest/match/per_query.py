"""Baseline: a stack join for one path at a time over the same streams; answers are put together."""

from __future__ import annotations

import numpy as np

from pathforest.match.focused import Streams
from pathforest.match.stacks import Sink, Stacks, Work
from pathforest.query.prefix import PrefixTree


def run_chain(tree: PrefixTree, leaf: int, streams: Streams, sink: Sink, stacks: Stacks, work: Work) -> None:
    """One query: the elements of its steps in document order, each stacked under what is open of the step before.

    At equal starts the deeper step goes first, so an element never contains itself; nothing after the
    last element of the last step is read.
    """
    chain = tree.chain(leaf)
    lists = [streams.get((tree.step[n].kind, tree.step[n].label)) for n in chain]
    if any(s is None or not len(s[0]) for s in lists):
        return
    step = np.repeat(np.arange(len(chain)), [len(s[0]) for s in lists])
    start, end, depth = (np.concatenate([s[c] for s in lists]) for c in range(3))
    order = np.lexsort((-step, start))
    order = order[: int(np.searchsorted(start[order], lists[-1][0][-1], "right"))]
    last, clean, size = len(chain) - 1, stacks.clean, stacks.size
    for k, l, r, d in zip(*(c[order].tolist() for c in (step, start, end, depth)), strict=True):  # noqa: E741
        work.read += 1
        pointer = 1
        if k:
            clean(chain[k - 1], l)
            pointer = size(chain[k - 1])
            if not pointer:
                continue
        if k == last:
            sink.accept(chain[k], (l, r, d), pointer)
        else:
            clean(chain[k], l)
            stacks.push(chain[k], (l, r, d), pointer)
            work.pushes += 1
    stacks.clear(chain)


def run_document(tree: PrefixTree, streams: Streams, mode: str, work: Work | None = None, limit: int | None = None, low: int = 0) -> Sink:
    """``tree`` holds one chain a query (no sharing)."""
    work = work or Work()
    streams = {k: tuple(np.asarray(c, np.int64) for c in s) for k, s in streams.items()}
    work.elements = sum(len(s[0]) for s in streams.values())
    stacks = Stacks(tree)
    sink = Sink(tree, stacks, mode, work, limit, low)
    for leaf in (n for n in range(1, len(tree)) if tree.accepts[n]):
        run_chain(tree, leaf, streams, sink, stacks, work)
    return sink
