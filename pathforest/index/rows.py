"""Rows of a nested export in document order, with their columns as short texts.

A row becomes nodes, an element with its columns and their values, only in the task that matches it. Until then a column
takes one cell of a few characters: whether its value is null, one of those that the queries mention, or another one.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

from pathforest.match.focused import Line, Streams

#: Cells are written in digits to this base, from this character on.
BASE, FIRST = 64, ord("0")
#: Cells of a null and of a value that no query mentions; mentioned values follow in order.
NULL, OTHER, MENTIONED = 0, 1, 2


@dataclass(frozen=True)
class RowForm:
    """Label and column names of the rows of each depth from 1 on, and the values that queries mention.

    A row has one ancestor in each lesser depth, or none in the depths that are missing above it.
    """

    levels: tuple[tuple[str, tuple[str, ...]], ...]
    values: tuple[str, ...] = ()

    @property
    def width(self) -> int:
        """Characters of a cell."""
        width = 1
        while BASE**width < MENTIONED + len(self.values):
            width += 1
        return width

    def cells(self, values: Sequence[Column]) -> Column:
        """The columns of a row, given their values as texts, as one text."""
        digits = lambda code: F.lit("".join(chr(FIRST + code // BASE**k % BASE) for k in reversed(range(self.width))))

        def cell(value: Column) -> Column:
            out = F.when(value.isNull(), digits(NULL))
            for code, text in enumerate(self.values, MENTIONED):
                out = out.when(value == text, digits(code))
            return out.otherwise(digits(OTHER))

        return F.concat(F.lit(""), *map(cell, values))


class Fragment:
    """Consecutive rows of a document below copies of the ancestors of the first, in numbers of their own from 1 on.

    An element that is open at the end of the fragment ends there. Nodes are in document order: a row, its columns, each before its value,
    and the rows below. A missing level, 2 to ``lost`` above the first row or passed over later, is an element without a name.
    """

    def __init__(self, form: RowForm, depths: np.ndarray, lost: int, cells: pa.Array):
        self.form, self.copies = form, int(depths[0]) - 1
        depths = depths.astype(np.int64)
        jumps = np.maximum(np.diff(depths, prepend=depths[0] - 1) - 1, 0)
        into = np.repeat(np.arange(len(depths)), jumps)
        missing = depths[into] - jumps[into] + np.arange(len(into)) - np.repeat(np.cumsum(jumps) - jumps, jumps)
        copied = np.arange(1, depths[0])
        self.d = np.concatenate((copied, np.insert(depths, into, missing)))
        #: Depth of rows with a name, else 0.
        self.level = np.concatenate((np.where((copied > 1) & (copied <= lost), 0, copied), np.insert(depths, into, 0)))
        codes = _digits(cells, form.width)
        names = np.array([0] + [len(columns) for _, columns in form.levels])
        sizes = names[self.level]
        sizes[: self.copies] = 0  # a copy is there without its columns
        if sizes.sum() != len(codes):
            raise ValueError("rows have as many cells as their tables have columns")
        self.codes = codes
        self.row = np.repeat(np.arange(len(sizes)), sizes)
        self.at = np.arange(len(codes)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        self.full = codes != NULL
        held = np.concatenate(([0], np.cumsum(self.full)))
        first = np.concatenate(([0], np.cumsum(sizes)))
        #: Elements and values before each row, and in all.
        self.elements = np.concatenate(([0], np.cumsum(1 + sizes)))
        self.strings = held[first]
        #: Values before each column within its row.
        self.inside = held[:-1] - self.strings[self.row]

    def positions(self) -> tuple[np.ndarray, np.ndarray]:
        """Start and end numbers of the rows."""
        ends = np.full(len(self.d), len(self.d))
        for depth in range(1, int(self.d.max()) + 1):
            here, stops = np.flatnonzero(self.d == depth), np.flatnonzero(self.d <= depth)
            following = stops.searchsorted(here, "right")
            ends[here] = np.append(stops, len(self.d))[following]
        count = self.strings + 2 * self.elements
        return count[:-1] - self.d + 2, count[ends] - self.d + 1

    def streams(self, wanted: set) -> tuple[Line, Streams]:
        """Positions of the nodes of the wanted (kind, label) pairs."""
        l, r = self.positions()  # noqa: E741
        found: dict[tuple, list] = {}
        for depth, (label, columns) in enumerate(self.form.levels, 1):
            here = np.flatnonzero(self.level == depth)
            if ("e", label) in wanted and len(here):
                found.setdefault(("e", label), []).append((l[here], r[here], self.d[here]))
            for at, name in enumerate(columns):
                if ("e", name) in wanted:
                    own = np.flatnonzero((self.at == at) & (self.d[self.row] == depth))
                    if len(own):
                        start = self._starts(l, own)
                        found.setdefault(("e", name), []).append((start, start + 1 + self.full[own], self.d[self.row[own]] + 1))
        for code, value in enumerate(self.form.values, MENTIONED):
            if ("v", value) in wanted:
                own = np.flatnonzero(self.codes == code)
                if len(own):
                    start = self._starts(l, own) + 1
                    found.setdefault(("v", value), []).append((start, start, self.d[self.row[own]] + 2))
        streams = {}
        for key, parts in found.items():
            columns = [np.concatenate(c) for c in zip(*parts, strict=True)]
            order = np.argsort(columns[0], kind="stable")
            streams[key] = tuple(c[order] for c in columns)
        return Line([0], [0], [0], [self.copies + 1]), streams

    def _starts(self, l: np.ndarray, cells: np.ndarray) -> np.ndarray:  # noqa: E741
        return l[self.row[cells]] + 1 + 2 * self.at[cells] + self.inside[cells]

    def nodes(self, code_of: dict) -> tuple[np.ndarray, np.ndarray]:
        """Depths of all nodes in document order and their codes by (kind, label); others have code 0."""
        rows = (self.elements + self.strings)[:-1]
        cells = rows[self.row] + 1 + self.at + self.inside
        values = cells[self.full] + 1
        total = int(self.elements[-1] + self.strings[-1])
        depths, codes = np.empty(total, np.int8), np.zeros(total, np.int32)
        above = self.d[self.row]
        depths[rows], depths[cells], depths[values] = self.d, above + 1, above[self.full] + 2
        width = max(len(columns) for _, columns in self.form.levels)
        labels = np.zeros((len(self.form.levels) + 1, 1 + width), np.int32)
        for depth, (label, columns) in enumerate(self.form.levels, 1):
            labels[depth, : 1 + len(columns)] = [code_of.get(("e", x), 0) for x in (label, *columns)]
        codes[rows], codes[cells] = labels[self.level, 0], labels[above, 1 + self.at]
        texts = np.array([0] * MENTIONED + [code_of.get(("v", x), 0) for x in self.form.values], np.int32)
        codes[values] = texts[self.codes[self.full]]
        return depths, codes


def _digits(cells: pa.Array, width: int) -> np.ndarray:
    if cells.null_count:
        raise ValueError("a row without cells")
    large = cells.cast(pa.large_binary())
    offsets = np.frombuffer(large.buffers()[1], np.int64)[large.offset : large.offset + len(large) + 1]
    data = np.frombuffer(large.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]].astype(np.int32) - FIRST
    out = np.zeros(len(data) // width, np.int32)
    for k in range(width):
        out = out * BASE + data[k::width]
    return out
