"""Standing path queries on Structured Streaming.

Small documents, one a row, need no state: the batch matcher runs on a stream as it is. A
document whose tags arrive over many micro-batches keeps the automaton's run-time stack as state.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from pathforest import api
from pathforest.match.automaton import Automaton, Run, compile_automaton
from pathforest.query.paths import ELEMENT, VALUE, PathQuery, queries_from_df
from pathforest.query.prefix import build_prefix_tree

STREAMED = "query_id string, doc_id bigint, starts array<bigint>"


def with_lateness(stream: DataFrame, delay: str, time_col: str = "ts") -> DataFrame:
    """The stream with a watermark; times without a zone are cast first, as watermarks need one."""
    return stream.withColumn(time_col, F.col(time_col).cast("timestamp")).withWatermark(time_col, delay)


def dedupe_documents(stream: DataFrame, keys: list[str], delay: str, time_col: str = "ts") -> DataFrame:
    """The first of the rows with equal keys that arrive within the watermark's delay."""
    return with_lateness(stream, delay, time_col).dropDuplicatesWithinWatermark(keys)


def stream_match(bodies: DataFrame, queries: Iterable[PathQuery], output: str = "matched_queries", method: str = "automaton", **reading) -> DataFrame:
    """Answers for every arriving document: stateless, and the same rows as in a batch."""
    if output == "work":
        raise ValueError("work is measured in batches")
    return api.match_documents(bodies, queries, method, output, **reading)


#: Tags of one document that may wait for an earlier one; more are an error, as a tag must be missing.
MOST_EARLY = 1_000_000


class _Document:
    """One open document: the automaton's run, tags that came too early, and the next number awaited."""

    def __init__(self, machine: Automaton, state: bytes | None):
        self.run, self.number, self.early = Run(machine, "matches"), 1, {}
        if state:
            stacks = self.run.stacks
            self.run.frames, stacks.at, stacks.pointer, stacks.sums, self.number, self.early = pickle.loads(state)

    def state(self) -> bytes:
        s = self.run.stacks
        return pickle.dumps((self.run.frames, s.at, s.pointer, s.sums, self.number, self.early))

    def feed(self, seq: int, kind: str, label: str) -> None:
        if seq >= self.number:  # an earlier number has been seen: a repeated delivery
            self.early[seq] = (kind, label)
            if len(self.early) > MOST_EARLY:
                raise RuntimeError(f"tag {self.number} has not come, and {MOST_EARLY} later ones wait for it")
        while self.number in self.early:
            kind, label = self.early.pop(self.number)
            if kind == "E":
                self.run.close()
            else:
                self.run.open(VALUE if kind == "V" else ELEMENT, label, self.number, self.number)
                if kind == "V":
                    self.run.close()
            self.number += 1

    @property
    def complete(self) -> bool:
        return self.number > 1 and len(self.run.frames) == 1 and not self.early


def match_stream(events: DataFrame, queries: Iterable[PathQuery], idle_ms: int | None = None) -> DataFrame:
    """Matches over tag events ``doc_id, seq, ev, label``, as soon as the last element of each opens.

    ``seq`` counts a document's events from 1; events may arrive in any order and twice. A match
    gives its nodes' start numbers, as ends are not known yet. State follows height times active
    states; of a closed document an empty mark stays. ``idle_ms`` drops the state of documents idle
    for so long, and keeps the stream running batches; replays of bounded input leave it out.
    """
    machine = compile_automaton(build_prefix_tree(list(queries)))

    def step(key: tuple, chunks: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        held = state.get[0] if state.exists else None
        if held == b"":  # closed before; late repeats change nothing
            return
        doc = _Document(machine, held)
        for chunk in chunks:
            for seq, kind, label in sorted(zip(chunk["seq"], chunk["ev"], chunk["label"], strict=True)):
                doc.feed(int(seq), kind, label)
            found = doc.run.sink.rows
            if found:
                yield pd.DataFrame({"query_id": [q for q, _ in found], "doc_id": key[0], "starts": [[p[0] for p in m] for _, m in found]})
                found.clear()
        state.update((b"" if doc.complete else doc.state(),))
        if idle_ms is not None:
            state.setTimeoutDuration(idle_ms)

    return (
        events.select("doc_id", "seq", "ev", "label").groupBy("doc_id")
        .applyInPandasWithState(step, STREAMED, "run binary", "append", GroupStateTimeout.NoTimeout if idle_ms is None else GroupStateTimeout.ProcessingTimeTimeout)
    )


def tag_stream(bodies: DataFrame, **reading) -> DataFrame:
    """``doc_id, seq, ev, label`` of documents, for replaying them tag by tag."""
    from pathforest.index.events import tag_events

    options = api.READING | reading

    def run(chunks: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for chunk in chunks:
            rows = [(d, n, k, x) for d, b in zip(chunk["doc_id"], chunk["body"], strict=True) for n, (k, x) in enumerate(tag_events(b, **options), 1)]
            yield pd.DataFrame(rows, columns=["doc_id", "seq", "ev", "label"])

    return bodies.select("doc_id", "body").mapInPandas(run, "doc_id bigint, seq bigint, ev string, label string")


def windowed_counts(rows: DataFrame, size: str, slide: str | None = None, by: Iterable[str] = (), time_col: str = "ts") -> DataFrame:
    """Rows in each tumbling or sliding window, by ``by``; streams need :func:`with_lateness` first."""
    w = F.window(F.col(time_col).cast("timestamp") if dict(rows.dtypes)[time_col] == "timestamp_ntz" else F.col(time_col), size, slide or size)
    counted = rows.groupBy(w.alias("w"), *by).agg(F.count("*").alias("n"))
    return counted.select(F.col("w.start").alias("window_start"), *by, "n")


def session_bodies(events: DataFrame, gap: str, time_col: str = "ts") -> DataFrame:
    """One document a user's session: ``user_id, session_start, body``, events in time order.

    On a stream a session comes out once the watermark has passed its end.
    """
    timed = events.withColumn("ts", F.col(time_col).cast("timestamp")) if dict(events.dtypes)[time_col] != "timestamp" or time_col != "ts" else events
    item = F.struct("ts", "event_id", _event_body().alias("x"))
    grouped = timed.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.sort_array(F.collect_list(item)).alias("e"))
    body = F.concat(F.lit("<session>"), F.array_join(F.transform("e", lambda e: e["x"]), ""), F.lit("</session>"))
    return grouped.select("user_id", F.col("s.start").alias("session_start"), body.alias("body"))


def _event_body() -> Column:
    return F.concat(F.lit("<event><type>"), F.coalesce("event_type", F.lit("")), F.lit("</type></event>"))


def refresh_queries(bodies: DataFrame, query_table: Callable[[], DataFrame], write: Callable[[DataFrame, int], None], **options):
    """A stream writer that reads the standing queries anew for every micro-batch.

    ``query_table`` gives the table as it is now; ``write`` gets each batch's answers and its number,
    and must bear repeats of a number, as a batch is run again after a failure.
    """

    def each(batch: DataFrame, number: int) -> None:
        write(api.match_documents(batch, queries_from_df(query_table()), "automaton", "matched_queries", **options), number)

    return bodies.writeStream.foreachBatch(each)
