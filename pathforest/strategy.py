"""Which method to run: index or navigation, by query count, document size and a ready index."""

from __future__ import annotations

#: Query counts below this favour the index when it is ready; calibrate() measures it anew.
FEW_QUERIES = 500
#: A document of this many tags is large.
LARGE_DOCUMENT = 10_000


def choose_strategy(n_queries: int, doc_tags: int, index_ready: bool, few: int = FEW_QUERIES, large: int = LARGE_DOCUMENT) -> str:
    """``focused`` for few queries or large documents over a ready index; navigation for many over small ones.

    Without an index the trend is the same but the gap is small, so the index is built
    only for few queries over large documents.
    """
    if index_ready:
        return "focused" if n_queries < few or doc_tags >= large else "automaton"
    return "focused" if n_queries < few and doc_tags >= large else "automaton"


def calibrate(timings: list[tuple[int, float, float]]) -> int:
    """Least query count at which navigation wins, from ``(queries, automaton s, focused s)``; one above all if never."""
    for n, navigation, index in sorted(timings):
        if navigation < index:
            return n
    return max((n for n, _, _ in timings), default=0) + 1
