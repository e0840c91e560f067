"""Front door: run a query set over documents or an index, by any method, as a DataFrame.

Documents are rows of ``(id, body)``; a document is matched inside the task that reads it, so
on-the-fly methods have no shuffle. A materialized index is a table of tag streams
(:mod:`pathforest.index.tags`); only the streams that the queries mention are read.
The query set is compiled on the driver and shipped with the task closure: it is an argument,
and its size does not follow the data.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType

from pathforest import schema
from pathforest.index.events import tag_events
from pathforest.index.positions import BATCH, number_events
from pathforest.index.rows import Fragment, RowForm
from pathforest.match import automaton, focused, per_query
from pathforest.match.stacks import Deferred, Sink, Work
from pathforest.operators.fragments import SIZE, fragments
from pathforest.query.paths import PathQuery
from pathforest.query.prefix import PrefixTree, build_prefix_tree

METHODS = ("automaton", "focused", "per_query")
#: Numbers or rows of documents that the focused matcher takes at once.
LINE = 1 << 16
#: Rows of an export that are matched at once.
ROWS = 1 << 15
#: How bodies are read unless said otherwise.
READING = {"fmt": "html", "values": "string", "attrs": "drop", "recovery": "nearest"}
_SCHEMAS = {"matches": schema.MATCHES, "first_match": schema.MATCHES, "last_nodes": schema.MATCHES, "counts": schema.COUNTS, "matched_queries": schema.MATCHED, "work": schema.WORK}
_NODE = pa.list_(pa.struct([("l", pa.int64()), ("r", pa.int64()), ("d", pa.int32())]))


def streams_of(events: list, wanted: set | None = None, streams: dict | None = None, base: int = 0) -> dict:
    """Tag streams of one document in memory, no sort: a place is kept at the start tag, its end is patched at the close.

    ``streams`` and ``base`` append it to those of the documents before, with numbers after ``base``.
    """
    streams = {} if streams is None else streams
    open_: list[tuple | None] = []
    depth = 0
    for number, (kind, label) in enumerate(events, base + 1):
        if kind == "E":
            depth -= 1
            held = open_.pop()
            if held is not None:
                held[0][held[1]] = number
            continue
        key = ("v" if kind == "V" else "e", label)
        held = None
        if wanted is None or key in wanted:
            starts, ends, depths = streams.setdefault(key, ([], [], []))
            held = (ends, len(ends))
            starts.append(number)
            ends.append(number)
            depths.append(depth + 1)
        if kind == "S":
            open_.append(held)
            depth += 1
    return streams


def as_arrays(streams: dict) -> focused.Streams:
    return {k: tuple(np.array(c, np.int64) for c in s) for k, s in streams.items()}


class _Rows:
    """Collects what sinks hold and cuts it into Arrow batches."""

    def __init__(self, output: str, method: str):
        self.output, self.method = output, method
        self.rows: list[tuple] = []
        self.deferred: list[tuple[int, Deferred]] = []
        self.parts: list[pa.RecordBatch] = []
        self.waiting = 0

    def add(self, doc_id: int, sink: Sink) -> None:
        if self.output in automaton.POSITIONED:
            self.rows += [(q, doc_id, [{"l": p[0], "r": p[1], "d": p[2]} for p in match]) for q, match in sink.rows]
            self.deferred += [(doc_id, d) for d in sink.deferred]
        elif self.output == "counts":
            self.rows += [(q, doc_id, n) for q, n in sink.counts.items()]
        elif self.output == "matched_queries":
            self.rows += [(q, doc_id) for q in sink.counts]
        else:
            self.rows.append(sink.work.row(self.method, doc_id))

    def ready(self, last: bool = False) -> Iterator[pa.RecordBatch]:
        """Full batches, and what was deferred, piece by piece; at last also what fills no batch."""
        held, self.deferred = self.deferred, []
        for doc_id, deferred in held:
            for piece in deferred.pieces():
                self.parts += _pieces(doc_id, deferred.names, piece)
                self.waiting += len(piece) * len(deferred.names)
                if self.waiting >= BATCH:
                    yield from self._joined()
        if last:
            yield from self._joined()
        if last or len(self.rows) >= BATCH:
            yield self.batch()

    def _joined(self) -> Iterator[pa.RecordBatch]:
        parts, self.parts, self.waiting = self.parts, [], 0
        if parts:
            yield from pa.Table.from_batches(parts).combine_chunks().to_batches()

    def batch(self) -> pa.RecordBatch:
        kinds = {
            "matches": [pa.string(), pa.int64(), _NODE],
            "first_match": [pa.string(), pa.int64(), _NODE],
            "last_nodes": [pa.string(), pa.int64(), _NODE],
            "counts": [pa.string(), pa.int64(), pa.int64()],
            "matched_queries": [pa.string(), pa.int64()],
            "work": [pa.string()] + [pa.int64()] * 10,
        }[self.output]
        names = [f.strip().split(" ")[0] for f in _SCHEMAS[self.output].replace("struct<l:bigint,r:bigint,d:int>", "x").split(",")]
        columns = list(zip(*self.rows, strict=True)) if self.rows else [[] for _ in kinds]
        self.rows = []
        return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, kinds, strict=True)], names=names)


def _pieces(doc_id: int, names: list[str], piece: np.ndarray) -> Iterator[pa.RecordBatch]:
    n, steps, _ = piece.shape
    l, r, d = (np.ascontiguousarray(piece[:, :, c]).ravel() for c in range(3))  # noqa: E741
    node = pa.StructArray.from_arrays([pa.array(l), pa.array(r), pa.array(d.astype(np.int32))], fields=list(_NODE.value_type))
    matches = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * steps), node)
    for q in names:
        yield pa.RecordBatch.from_arrays([pa.repeat(q, n), pa.repeat(pa.scalar(doc_id, pa.int64()), n), matches], names=["query_id", "doc_id", "nodes"])


class _Line:
    """Documents gathered for one run of the focused matcher."""

    def __init__(self, ready: focused.Focused, wanted: set, mode: str, limit: int | None, rows: _Rows):
        self.ready, self.wanted, self.mode, self.limit, self.rows = ready, wanted, mode, limit, rows
        self.reset()

    def reset(self) -> None:
        self.names, self.bases, self.streams, self.base = [], [], {}, 0

    def add(self, doc_id: int, events: list) -> None:
        self.names.append(doc_id)
        self.bases.append(self.base)
        streams_of(events, self.wanted, self.streams, self.base)
        self.base += len(events) + 1

    def run(self) -> Iterator[pa.RecordBatch]:
        if self.names:
            line = focused.Line(self.names, self.bases, self.bases)
            for place, sink in self.ready.answers(line, as_arrays(self.streams), self.mode, self.limit):
                self.rows.add(self.names[place], sink)
                yield from self.rows.ready()
        self.reset()


def match_documents(
    docs: DataFrame,
    queries: Iterable[PathQuery],
    method: str = "automaton",
    output: str = "matches",
    id_col: str = "doc_id",
    body_col: str = "body",
    share: bool = True,
    limit: int | None = None,
    **reading,
) -> DataFrame:
    """Answers over unindexed documents; the index methods build each document's streams in the same task.

    ``output``: ``matches``, ``counts``, ``matched_queries``, ``first_match``, ``last_nodes`` (each node that ends a match
    once, however many end in it, as a match of one node) or ``work``. ``limit`` raises
    when a document has more matches; nothing is ever cut silently. Null bodies are empty documents. A body is text, or an
    array of tokens that columns were turned into (``S`` and a tag, ``V`` and a string, ``E``), which needs no parsing.
    """
    if method not in METHODS or output not in _SCHEMAS:
        raise ValueError(f"method is one of {METHODS}, output of {tuple(_SCHEMAS)}")
    options = READING | reading
    queries = list(queries)
    mode = {"work": "counts", "matches": "deferred"}.get(output, output)

    tree = build_prefix_tree(queries, share=share and method != "per_query")
    spelled = isinstance(docs.schema[body_col].dataType, ArrayType)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted, rows = set(tree.keys()), _Rows(output, method)
        machine = automaton.compile_automaton(tree) if method == "automaton" else None
        line = _Line(focused.Focused(tree), wanted, mode, limit, rows) if method == "focused" else None
        for batch in batches:
            for doc_id, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                events = [(t[0], t[1:]) for t in body or ()] if spelled else list(tag_events(body, **options))
                if line:
                    line.add(doc_id, events)
                    if line.base >= LINE:
                        yield from line.run()
                elif machine:
                    rows.add(doc_id, automaton.run_document(machine, events, mode, Work(), limit))
                else:
                    rows.add(doc_id, per_query.run_document(tree, streams_of(events, wanted), mode, Work(), limit))
                yield from rows.ready()
        if line:
            yield from line.run()
        yield from rows.ready(last=True)

    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(body_col).alias("body"))
    return source.mapInArrow(run, _SCHEMAS[output])


def match_index(
    nodes: DataFrame,
    queries: Iterable[PathQuery],
    method: str = "focused",
    output: str = "matches",
    share: bool = True,
    limit: int | None = None,
    fragment: int = SIZE,
) -> DataFrame:
    """Answers over positioned nodes or an opened tag index (``doc_id, l, r, d, label, kind``).

    Only rows of the queries' tags are shuffled, to bring a fragment's streams together: a
    document of more than ``fragment`` numbers is matched in as many tasks, each of which also
    gets the ancestors of its cut and emits the matches that end in it. Fragments pass through a task in
    order; the prefix tree is made ready once a task, and small documents are matched many at once.
    The automaton needs all nodes. ``limit`` holds for a fragment.
    """
    queries = list(queries)
    tree = build_prefix_tree(queries, share=share and method != "per_query")
    mode = {"work": "counts", "matches": "deferred"}.get(output, output)
    rows = nodes.select("doc_id", "l", "r", "d", "label", "kind")
    if method != "automaton":
        rows = rows.where(of_tags(tree))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = _Rows(output, method)
        if method == "focused":
            ready = focused.Focused(tree)
        machine = automaton.compile_automaton(tree) if method == "automaton" else None
        for line, streams in _lines(batches, fragment):
            if method == "focused":
                for place, sink in ready.answers(line, streams, mode, limit):
                    out.add(line.names[place], sink)
                    yield from out.ready()
                continue
            for place, own in _split(line, streams):
                if machine:
                    nodes_of = ((l, r, label, kind) for (kind, label), (ls, rs, _) in own.items() for l, r in zip(ls.tolist(), rs.tolist(), strict=True))  # noqa: E741
                    sink = automaton.run_nodes(machine, nodes_of, mode, Work(), limit, line.lows[place])
                else:
                    sink = per_query.run_document(tree, own, mode, Work(), limit, line.lows[place])
                out.add(line.names[place], sink)
                yield from out.ready()
        yield from out.ready(last=True)

    cut = fragments(rows, fragment).select("doc_id", "frag", "l", "r", "d", "label", "kind")
    found = cut.repartition("doc_id", "frag").sortWithinPartitions("doc_id", "frag", "l").mapInArrow(run, _SCHEMAS[output])
    return _of_documents(found, output)


def match_rows(rows: DataFrame, form: RowForm, queries: Iterable[PathQuery], method: str = "focused", fragment: int = ROWS) -> DataFrame:
    """``counts`` over the rows ``d, lost, cells`` of one document, whose partitions are runs of it in document order.

    At least ``fragment`` rows are matched at once, where they are, below copies of the ancestors of the first; nodes are spelled out
    there: of the queries' tags for the focused matcher, all of them for the automaton. The document's id is 0.
    """
    if method not in ("focused", "automaton"):
        raise ValueError("method is 'focused' or 'automaton'")
    tree = build_prefix_tree(list(queries))
    lost = set(tree.labels("v")) - set(form.values)
    if lost:
        raise ValueError(f"values that the rows' form does not hold: {sorted(lost)}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, wanted, total = _Rows("counts", method), set(tree.keys()), Counter()
        ready = focused.Focused(tree) if method == "focused" else None
        machine = automaton.Navigation(automaton.compile_automaton(tree)) if method == "automaton" else None
        for cut in _cuts(batches, form, fragment):
            if machine:
                machine.read(*cut.nodes(machine.code_of), cut.copies)
                continue
            line, streams = cut.streams(wanted)
            found = ready.counts(streams, line.lows[0])
            if found is None:
                ((_, sink),) = ready.answers(line, streams, "counts")
                found = sink.counts
            total.update(found)
        out.rows = [(q, 0, n) for q, n in (machine.counts() if machine else total).items()]
        yield from out.ready(last=True)

    return _of_documents(rows.select("d", "lost", "cells").mapInArrow(run, _SCHEMAS["counts"]), "counts")


def _cuts(batches: Iterator[pa.RecordBatch], form: RowForm, fragment: int) -> Iterator[Fragment]:
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in chain(batches, [None]):
        if batch is not None and batch.num_rows:
            held.append(batch)
            size += batch.num_rows
        if size and (batch is None or size >= fragment):
            table = pa.Table.from_batches(held).combine_chunks()
            yield Fragment(form, table["d"].to_numpy(), table["lost"][0].as_py(), table["cells"].chunk(0))
            held, size = [], 0


def _lines(batches: Iterator[pa.RecordBatch], fragment: int) -> Iterator[tuple[focused.Line, focused.Streams]]:
    """Whole fragments of sorted rows, at least ``LINE`` rows at a time, as streams on one line of numbers."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        if batch.num_rows:
            held.append(batch)
            size += batch.num_rows
        if size >= LINE:
            table = pa.Table.from_batches(held)
            whole = _starts(table)[-1]
            if whole:
                yield _on_a_line(table.slice(0, whole), fragment)
                held = table.slice(whole).to_batches()
                size = table.num_rows - whole
    if size:
        yield _on_a_line(pa.Table.from_batches(held), fragment)


def _starts(table: pa.Table) -> np.ndarray:
    doc, frag = table["doc_id"].to_numpy(), table["frag"].to_numpy()
    return np.flatnonzero(np.concatenate(([True], (doc[1:] != doc[:-1]) | (frag[1:] != frag[:-1]))))


def _on_a_line(table: pa.Table, fragment: int) -> tuple[focused.Line, focused.Streams]:
    starts = _starts(table)
    l, r, d = (table[c].to_numpy().astype(np.int64) for c in ("l", "r", "d"))  # noqa: E741
    least, room = l[starts], np.maximum.reduceat(r, starts) - l[starts] + 2
    begins = np.cumsum(room) - room
    shifts = begins - least
    shift = np.repeat(shifts, np.diff(np.append(starts, len(l))))
    named, kinds = table["label"].combine_chunks().dictionary_encode(), table["kind"].combine_chunks().dictionary_encode()
    code = named.indices.to_numpy().astype(np.int64) * len(kinds.dictionary) + kinds.indices.to_numpy()
    order = np.argsort(code, kind="stable")
    cuts = np.flatnonzero(np.diff(code[order], prepend=-1))
    names, words = named.dictionary.to_pylist(), kinds.dictionary.to_pylist()
    streams = {}
    for at in np.split(order, cuts[1:]):
        k, w = divmod(int(code[at[0]]), len(words))
        streams[words[w], names[k]] = (l[at] + shift[at], r[at] + shift[at], d[at])
    doc, frag = table["doc_id"].to_numpy()[starts], table["frag"].to_numpy()[starts]
    return focused.Line(doc.tolist(), begins, shifts, (frag * fragment).tolist()), streams


def _split(line: focused.Line, streams: focused.Streams) -> Iterator[tuple[int, focused.Streams]]:
    """The streams of each document by itself, in its own numbers."""
    cuts = {k: s[0].searchsorted(line.begins) for k, s in streams.items()}
    for place, shift in enumerate(line.shifts.tolist()):
        own = {}
        for k, (l, r, d) in streams.items():  # noqa: E741
            a, b = cuts[k][place], cuts[k][place + 1] if place + 1 < len(line.names) else len(l)
            if a < b:
                own[k] = (l[a:b] - shift, r[a:b] - shift, d[a:b])
        yield place, own


def _of_documents(found: DataFrame, output: str) -> DataFrame:
    """Put the fragments' rows of a document together, for outputs that hold one row a query or document."""
    if output in ("matches", "last_nodes"):
        return found
    if output == "counts":
        return found.groupBy("query_id", "doc_id").agg(F.sum("n").alias("n"))
    if output == "matched_queries":
        return found.distinct()
    if output == "first_match":
        return found.groupBy("query_id", "doc_id").agg(F.min("nodes").alias("nodes"))
    peaks = ("peak_states", "peak_depth")
    return found.groupBy("method", "doc_id").agg(*[(F.max if c in peaks else F.sum)(c).alias(c) for c in found.columns[2:]])


def match_streams(grouped: DataFrame, queries: Iterable[PathQuery], method: str = "focused", output: str = "matches", limit: int | None = None) -> DataFrame:
    """Answers over :func:`pathforest.index.tags.shred_grouped` rows, which hold whole streams."""
    tree = build_prefix_tree(list(queries))
    flat = grouped.where(of_tags(tree)).select("doc_id", "label", "kind", F.explode(F.arrays_zip("l", "r", "d")).alias("p"))
    return match_index(flat.select("doc_id", "label", "kind", "p.l", "p.r", "p.d"), queries, method, output, limit=limit)


def of_tags(tree: PrefixTree) -> Column:
    """Rows of the (kind, label) pairs that the tree mentions."""
    by_kind = {k: tree.labels(k) for k in ("e", "v")}
    return F.lit(False) if not any(by_kind.values()) else _any([(F.col("kind") == k) & F.col("label").isin(v) for k, v in by_kind.items() if v])


def _any(conditions: list[Column]) -> Column:
    out = conditions[0]
    for c in conditions[1:]:
        out = out | c
    return out


def match_paths(source: DataFrame, queries: Iterable[PathQuery], strategy: str = "auto", output: str = "matches", doc_tags: int = 1000, **options) -> DataFrame:
    """Choose a method by :func:`pathforest.strategy.choose_strategy` and run it.

    A source with position columns is an index; any other has bodies.
    """
    from pathforest.strategy import choose_strategy

    queries = list(queries)
    indexed = {"l", "r", "d", "label"} <= set(source.columns)
    method = choose_strategy(len(queries), doc_tags, indexed) if strategy == "auto" else strategy
    return match_index(source, queries, method, output, **options) if indexed else match_documents(source, queries, method, output, **options)


def render(matches: DataFrame) -> DataFrame:
    """Flat form: ``query_id, doc_id, match`` with ``l:r,d`` nodes joined by bars."""
    text = F.array_join(F.transform("nodes", lambda n: F.concat(n["l"].cast("string"), F.lit(":"), n["r"].cast("string"), F.lit(","), n["d"].cast("string"))), "|")
    return matches.select("query_id", "doc_id", text.alias("match"))


def project_step(matches: DataFrame, step: int) -> DataFrame:
    """Distinct nodes that one step (from 0, negative from the end) takes: a unary answer."""
    node = F.element_at("nodes", step + 1 if step >= 0 else step)
    return matches.select("query_id", "doc_id", node["l"].alias("l"), node["r"].alias("r"), node["d"].alias("d")).dropDuplicates()


def wide(matches: DataFrame, query: PathQuery) -> DataFrame:
    """One column a step for the answers of one query."""
    steps = [F.col("nodes")[i].alias(f"s{i}_{s.label}") for i, s in enumerate(query.steps)]
    return matches.where(F.col("query_id") == query.query_id).select("doc_id", *steps)


def compose(left: DataFrame, step_left: int, right: DataFrame, step_right: int) -> DataFrame:
    """Pairs of answers that share a node: how branching answers arise from linear ones."""
    at = lambda step: F.element_at("nodes", step + 1 if step >= 0 else step)["l"]
    a = left.select("doc_id", at(step_left).alias("l"), F.col("query_id").alias("left_id"), F.col("nodes").alias("left_nodes"))
    b = right.select("doc_id", at(step_right).alias("l"), F.col("query_id").alias("right_id"), F.col("nodes").alias("right_nodes"))
    return a.join(b, ["doc_id", "l"])


def union_answers(*answers: DataFrame) -> DataFrame:
    out = answers[0]
    for more in answers[1:]:
        out = out.unionByName(more)
    return out


def diff_matches(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows in one answer but not the other, with multiplicity; empty for equal answers."""
    x, y = render(a), render(b)
    return x.exceptAll(y).withColumn("side", F.lit("left")).unionByName(y.exceptAll(x).withColumn("side", F.lit("right")))
