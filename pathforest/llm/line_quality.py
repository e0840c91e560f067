"""Document quality from lines: a linear-chain conditional random field over neighbouring-line features.

Every line of a text is good or bad. A line's features are shares of character
classes, word lengths and repetitions of its own and of the lines before and after
it. The chain is fitted by its exact likelihood; forward-backward marginals of a
document's lines, weighted by their length, give its quality, which one logistic map
brings to a probability.

Labels come with documents, so each line of a labelled document takes its label.
The field is fitted on a bounded sample of labelled documents (``SAMPLE_DOCS``);
scoring reads whole texts, whatever their length.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pathforest.llm.scratch import discard, give_back, materialise

#: Labelled documents that the field is fitted on at most, and their lines in all; whole texts are taken up to either.
SAMPLE_DOCS, SAMPLE_LINES = 2000, 100_000
STEPS, RATE, DECAY = 200, 0.1, 3e-4
#: Bytes that are turned into features at once; a longer text is a block of its own.
BLOCK_BYTES = 1 << 19

_CLASSES = ("letter", "capital", "digit", "space", "sentence", "symbol", "bar", "bang", "other")


def _class_table() -> np.ndarray:
    table = np.full(256, _CLASSES.index("other"), np.uint8)
    for chars, name in (
        (bytes(range(97, 123)) + bytes(range(128, 256)), "letter"),
        (bytes(range(65, 91)), "capital"),
        (b"0123456789", "digit"),
        (b" \t\r\n\x0b\x0c", "space"),
        (b".,;:?'\"()-", "sentence"),
        (b"#$%&*@^~<>{}[]=_+\\/`", "symbol"),
        (b"|", "bar"),
        (b"!", "bang"),
    ):
        table[list(chars)] = _CLASSES.index(name)
    return table


_TABLE = _class_table()
_SPACE = _CLASSES.index("space")
OWN = (*[f"share of {c}" for c in _CLASSES], "log length", "words", "word length", "same as last word", "same as a word before", "same as the third word before")
WIDTH = 3 * len(OWN) + 3


def line_features(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features of every line, weight (bytes and one) of every line, number of lines of each text."""
    encoded = [t.encode() for t in texts]
    raw = np.frombuffer(b"\n".join(encoded) + b"\n", np.uint8)
    ends = np.flatnonzero(raw == 10)
    starts = np.concatenate(([0], ends[:-1] + 1))
    lines = np.fromiter((e.count(b"\n") + 1 for e in encoded), np.int64, len(encoded))
    length = (ends - starts).astype(np.float64)
    classes = _TABLE[raw]
    divisor = np.maximum(length, 1)
    kinds = len(_CLASSES)
    place = np.repeat(np.arange(len(ends), dtype=np.int32) * kinds, ends - starts + 1)
    place += classes
    shares = np.bincount(place, minlength=kinds * len(ends)).reshape(-1, kinds).astype(np.float64)
    shares[:, _SPACE] -= 1  # the line feed
    columns = [shares[:, k] / divisor for k in range(kinds)]

    blank = classes == _SPACE
    first = np.flatnonzero(~blank & np.concatenate(([True], blank[:-1])))
    last = np.flatnonzero(~blank & np.concatenate((blank[1:], [True])))
    # a word's letters in lower case, each times a power of an odd number, summed: a hash without a loop
    small = (raw | np.where(classes == 1, 32, 0)).astype(np.uint64)
    running = np.concatenate((np.zeros(1, np.uint64), np.cumsum(small * small * np.uint64(0x9E3779B97F4A7C15) + small, dtype=np.uint64)))
    words = running[last + 1] - running[first] if len(first) else np.zeros(0, np.uint64)
    line_of = np.searchsorted(ends, first)
    counts = np.bincount(line_of, minlength=len(ends)).astype(np.float64)
    word_divisor = np.maximum(counts, 1)
    columns.append(np.log1p(length) / 6)
    columns.append(np.log1p(counts) / 5)
    columns.append(np.bincount(line_of, weights=last - first + 1, minlength=len(ends)) / word_divisor / 10)

    def repeated(lag: int) -> np.ndarray:
        same = np.zeros(len(words))
        same[lag:] = (words[lag:] == words[:-lag]) & (line_of[lag:] == line_of[:-lag])
        return np.bincount(line_of, weights=same, minlength=len(ends)) / word_divisor

    order = np.lexsort((words, line_of))
    again = np.zeros(len(words))
    if len(words):
        w, at = words[order], line_of[order]
        again[1:] = (w[1:] == w[:-1]) & (at[1:] == at[:-1])
        seen = np.bincount(at, weights=again, minlength=len(ends)) / word_divisor
    else:
        seen = np.zeros(len(ends))
    columns += [repeated(1), seen, repeated(3)]
    own = np.stack(columns, axis=1).astype(np.float32)

    text_of = np.repeat(np.arange(len(lines)), lines)
    same_text = np.concatenate(([False], text_of[1:] == text_of[:-1]))
    before = np.where(same_text[:, None], np.concatenate((own[:1], own[:-1])), 0)
    next_same = np.concatenate((same_text[1:], [False]))
    after = np.where(next_same[:, None], np.concatenate((own[1:], own[:1])), 0)
    edges = np.stack((np.ones(len(own)), ~same_text, ~next_same), axis=1)
    return np.concatenate((own, before, after, edges), axis=1).astype(np.float32), length + 1, lines


@dataclass
class Field:
    """Weights of two states (0 bad, 1 good), transitions, and the logistic map of the length-weighted quality."""

    weights: np.ndarray
    transitions: np.ndarray
    mean: np.ndarray
    scale: np.ndarray
    slope: float = 1.0
    shift: float = 0.0

    def potentials(self, features: np.ndarray) -> np.ndarray:
        return ((features - self.mean) / self.scale) @ self.weights

    def marginals(self, features: np.ndarray, lines: np.ndarray) -> np.ndarray:
        """Probability that a line is good, for every line."""
        return _forward_backward(self.potentials(features), self.transitions, lines)[0][:, 1]

    def quality(self, features: np.ndarray, weight: np.ndarray, lines: np.ndarray) -> np.ndarray:
        """Length-weighted mean of the marginals of each document."""
        if not len(lines):
            return np.zeros(0)
        text_of = np.repeat(np.arange(len(lines)), lines)
        good = np.bincount(text_of, weights=self.marginals(features, lines) * weight, minlength=len(lines))
        return good / np.bincount(text_of, weights=weight, minlength=len(lines))

    def score(self, features: np.ndarray, weight: np.ndarray, lines: np.ndarray) -> np.ndarray:
        q = np.clip(self.quality(features, weight, lines), 1e-6, 1 - 1e-6)
        return 1 / (1 + np.exp(-(self.slope * np.log(q / (1 - q)) + self.shift)))


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return (top + np.log(np.exp(x - top).sum(axis=axis, keepdims=True))).squeeze(axis)


def _forward_backward(unary: np.ndarray, transitions: np.ndarray, lines: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Marginals of lines, expected transitions and the summed log partition; all texts step together."""
    starts = np.concatenate(([0], np.cumsum(lines)[:-1]))
    order = np.argsort(-lines, kind="stable")
    starts, sizes = starts[order], lines[order]
    longest = int(sizes[0]) if len(sizes) else 0
    alive = np.searchsorted(-sizes, -np.arange(1, longest + 1), side="right")
    forward, backward = np.empty_like(unary, dtype=np.float64), np.zeros_like(unary, dtype=np.float64)
    unary = unary.astype(np.float64)
    if longest:
        forward[starts] = unary[starts]
    for t in range(1, longest):
        at = starts[: alive[t]] + t
        forward[at] = unary[at] + _lse(forward[at - 1][:, :, None] + transitions[None], 1)
    for t in range(longest - 2, -1, -1):
        at = starts[: alive[t + 1]] + t
        backward[at] = _lse(transitions[None] + (unary[at + 1] + backward[at + 1])[:, None, :], 2)
    log_z = _lse(forward[starts + sizes - 1], 1) if longest else np.zeros(0)
    z = np.empty(len(unary))
    z[...] = np.repeat(log_z[np.argsort(order, kind="stable")], lines)
    both = np.exp(forward + backward - z[:, None])
    inner = np.ones(len(unary), bool)
    inner[starts] = False
    at = np.flatnonzero(inner)
    pairs = forward[at - 1][:, :, None] + transitions[None] + (unary[at] + backward[at])[:, None, :] - z[at][:, None, None]
    return both, np.exp(pairs).sum(axis=0), float(log_z.sum())


def fit_field(features: np.ndarray, weight: np.ndarray, lines: np.ndarray, labels: np.ndarray) -> Field:
    """Penalised likelihood by Adam over the whole sample; then the logistic map, on the same documents."""
    text_of = np.repeat(np.arange(len(lines)), lines)
    states = labels[text_of]
    mean, scale = features.mean(axis=0), features.std(axis=0) + 1e-3
    mean[-3], scale[-3] = 0, 1
    field = Field(np.zeros((features.shape[1], 2)), np.zeros((2, 2)), mean, scale)
    x = (features - mean) / scale
    inner = np.flatnonzero(np.concatenate(([False], text_of[1:] == text_of[:-1])))
    observed = np.zeros((2, 2))
    np.add.at(observed, (states[inner - 1], states[inner]), 1)
    truth = np.eye(2)[states]
    values = [field.weights, field.transitions]
    first, second = [np.zeros_like(v) for v in values], [np.zeros_like(v) for v in values]
    for step in range(1, STEPS + 1):
        both, expected, _ = _forward_backward(x @ field.weights, field.transitions, lines)
        slopes = [x.T @ (both - truth) / len(x) + DECAY * field.weights, (expected - observed) / len(x) + DECAY * field.transitions]
        for v, g, m, s in zip(values, slopes, first, second, strict=True):
            m *= 0.9
            m += 0.1 * g
            s *= 0.999
            s += 0.001 * g * g
            v -= RATE * (m / (1 - 0.9**step)) / (np.sqrt(s / (1 - 0.999**step)) + 1e-8)
    q = np.clip(field.quality(features, weight, lines), 1e-6, 1 - 1e-6)
    field.slope, field.shift = _logistic(np.log(q / (1 - q)), labels)
    return field


def _logistic(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and shift of a slightly penalised logistic regression, by Newton steps."""
    design, w = np.stack((x, np.ones(len(x))), axis=1), np.array([0.5, 0.0])
    penalty = np.diag([1.0, 0.1])
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(design @ w, -30, 30)))
        step = np.linalg.solve((design * (p * (1 - p))[:, None]).T @ design + penalty, design.T @ (p - y) + penalty @ w)
        w = w - np.clip(step, -1, 1)
    return float(w[0]), float(w[1])


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample: int = SAMPLE_DOCS) -> Field:
    """Fit on at most ``sample`` labelled documents, chosen by a hash of their id, and about ``SAMPLE_LINES`` lines.

    Rows of ``labels`` with a null id or label are passed over; of repeated ids the smallest
    label counts. Documents are taken whole, in the order of the hash, those that no longer fit the bound of lines
    are passed over. Only line features reach the driver. Without labelled documents, or with one
    label only, every score is that share.
    """
    chosen = (
        labels.select(F.col(id_col).alias("__id"), F.col(label_col).cast("int").alias("__label"))
        .dropna()
        .groupBy("__id")
        .agg(F.min("__label").alias("__label"))
        .orderBy(F.xxhash64("__id"), "__id")
        .limit(sample)
    )
    # at most ``sample`` rows, so the broadcast is bounded
    marked = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).join(F.broadcast(chosen), "__id")
    lines = F.length(F.regexp_replace(F.coalesce("__text", F.lit("")), "[^\n]", "")) + 1
    marked = materialise(marked.select("__id", "__text", "__label", lines.alias("__lines"), F.xxhash64("__id").alias("__turn")), "quality-sample")
    total, fitting = 0, set()
    counted = marked.groupBy("__id", "__turn").agg(F.sum("__lines").alias("lines")).orderBy("__turn", "__id").collect()
    for row in counted:
        if total + row["lines"] <= SAMPLE_LINES:
            total += row["lines"]
            fitting.add(row["__id"])
    marked = marked.where(F.col("__id").isin(sorted(fitting))) if len(fitting) < len(counted) else marked

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            kept = []
            for text in batch.column(1).to_pylist():
                features, weight, _ = line_features([text or ""])
                kept.append((features.tobytes(), weight.tobytes()))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(2), pa.array([k[0] for k in kept], pa.binary()), pa.array([k[1] for k in kept], pa.binary())],
                names=["id", "label", "features", "weight"],
            )

    found = marked.select(F.col("__id").cast("long").alias("id"), "__text", "__label").mapInArrow(run, "id bigint, label int, features binary, weight binary")
    rows = sorted(found.collect(), key=lambda r: (r.id, r.features, r.label))
    discard(marked)
    labels_of = np.array([int(r.label > 0) for r in rows])
    if len(set(labels_of)) < 2:
        share = float(labels_of.mean()) if len(rows) else 0.5
        flat = Field(np.zeros((WIDTH, 2)), np.zeros((2, 2)), np.zeros(WIDTH), np.ones(WIDTH))
        flat.shift = float(np.log((share * 0.98 + 0.01) / (1 - share * 0.98 - 0.01)))
        return flat
    parts = [np.frombuffer(r.features, np.float32).reshape(-1, WIDTH) for r in rows]
    weights = np.concatenate([np.frombuffer(r.weight, np.float64) for r in rows])
    return fit_field(np.concatenate(parts), weights, np.array([len(p) for p in parts]), labels_of)


def _blocks(texts: list[str]) -> Iterator[list[str]]:
    block, size = [], 0
    for t in texts:
        if block and size + len(t) > BLOCK_BYTES:
            yield block
            block, size = [], 0
        block.append(t)
        size += len(t)
    if block:
        yield block


def score_documents(docs: DataFrame, field: Field, text_col: str = "text", score_col: str = "score") -> DataFrame:
    """``docs`` with a score of 0 to 1 for every row, in one narrow pass over whole texts.

    Null and empty texts count as one empty line and get the field's score for it. An input column
    named like the score is replaced. Repeated rows score alike.
    """
    kept = docs.drop(score_col)
    names = kept.columns
    schema = T.StructType([*kept.schema.fields, T.StructField(score_col, T.DoubleType())])
    at = names.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = [field.score(*line_features(b)) for b in _blocks([t or "" for t in batch.column(at).to_pylist()])]
            # rounded, as the last digits depend on the texts that share a matrix product
            values = np.round(np.concatenate(scores), 9) if scores else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(values, pa.float64())], names=[*names, score_col])
        give_back()

    return kept.mapInArrow(run, schema)
