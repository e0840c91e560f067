"""Concatenate-and-cut packing: two passes of prefix sums, then fixed windows.

Pass one tokenises each text once and writes its ids, its local offset inside the
partition and the partition's number. The partitions' token totals, one row each,
are summed up to global offsets. Pass two adds them and cuts the one long stream at
every ``window`` tokens; a document that crosses a cut becomes several pieces with
boundary records. Only the last sequence can need padding.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathforest.llm.scratch import give_back, materialise

#: Words that a worker remembers at most; longer words are forgotten after their batch.
CACHE_ENTRIES = 400_000
CACHE_LENGTH = 48
#: Words that are encoded as one text, and such texts that one call of the tokenizer gets at most.
JOINED_WORDS, CALL_TEXTS = 64, 256
#: Marks that end words; a letter or digit before them always ends a token.
TAIL = ".,!?;:#$%&*|"
#: The first of these that is one id stands between words; words that hold it are encoded alone.
FENCES = "\u00b6\u00a7\u2020\u2021\u00a4\u00ac\u2605\u25cf\u2192\u00ae\u00a9"
#: Characters of texts whose words are looked up together; a longer text is alone.
CALL_CHARACTERS = 1_500_000
#: White space for Python but not for the tokenizer.
NOT_BLANK = ("\x1c", "\x1d", "\x1e", "\x1f")


#: Letters that stay one letter when normalised, so no mark of theirs joins the tail.
CORE_END = "[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u024f]"


def _gather(held: list[bytes] | tuple[np.ndarray, np.ndarray], codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ids of the parts that ``codes`` name, in turn, and how many each gives."""
    if isinstance(held, list):
        sizes = np.fromiter(map(len, held), np.int64, len(held)) // 4
        flat = np.frombuffer(b"".join(held), dtype="<u4")
    else:
        flat, sizes = held
    starts, lengths = np.cumsum(sizes) - sizes, sizes[codes]
    shift = starts[codes] - (np.cumsum(lengths) - lengths)
    return flat[np.arange(lengths.sum()) + np.repeat(shift, lengths)], lengths


class WordEncoder:
    """Ids of texts by a tokenizer that drops white space and folds case, word by word.

    White space separates tokens for such a tokenizer, so a text's ids are those of its
    words in turn. A word is a core and marks at its end; both are encoded once while they
    are remembered. The tokenizer itself encodes every core and mark.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self._tokenizer = Tokenizer.from_file(path)
        # how added tokens begin, up to the first letter, which may stand in either case
        added = {t.content for t in self._tokenizer.get_added_tokens_decoder().values()}
        self._heads = sorted({next(t[:k] for k in range(len(t) + 1) if t[k : k + 1].isalpha() or k == len(t)) for t in added if t})
        single = [(c, self._ids(c)) for c in FENCES]
        self._fence, self._fence_id = next(((c, int(ids[0])) for c, ids in single if len(ids) == 1), (None, -1))
        self._known: dict[str, bytes] = {}

    def _ids(self, text: str) -> np.ndarray:
        return np.array(self._tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4")

    def _encode(self, words: list[str]) -> None:
        """Remember the ids of ``words``, many in one call."""
        known, fence = self._known, self._fence
        joinable = [w for w in words if fence and fence not in w]
        groups = [joinable[i : i + JOINED_WORDS] for i in range(0, len(joinable), JOINED_WORDS)]
        for at in range(0, len(groups), CALL_TEXTS):
            call = groups[at : at + CALL_TEXTS]
            texts = [f" {fence} ".join(g) + f" {fence}" for g in call]
            for group, found in zip(call, self._tokenizer.encode_batch_fast(texts, add_special_tokens=False), strict=True):
                ids = np.array(found.ids, dtype="<u4")
                ends = np.flatnonzero(ids == self._fence_id)
                if len(ends) == len(group):  # else a word has the fence's id otherwise
                    raw, begin = ids.tobytes(), 0
                    for w, end in zip(group, (ends * 4).tolist(), strict=True):
                        known[w] = raw[begin:end]
                        begin = end + 4
        known.update((w, self._ids(w).tobytes()) for w in words if w not in known)

    def _look_up(self, parts: list[str]) -> list[bytes]:
        every = set(parts)
        fresh = every - self._known.keys()
        if len(self._known) + len(fresh) > CACHE_ENTRIES:
            self._known.clear()
            fresh = every
        self._encode(list(fresh))
        out = list(map(self._known.__getitem__, parts))
        for w in fresh:
            if len(w) > CACHE_LENGTH:
                del self._known[w]
        return out

    def _distinct(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of distinct words one after the other, and how many each has: those of its core, then of its tail."""
        words = pc.if_else(pc.string_is_ascii(words), pc.ascii_lower(words), words)  # the tokenizer folds case, as ASCII does
        tailed = pc.match_substring_regex(words, f"{CORE_END}[{TAIL}]+$")
        core = pc.if_else(tailed, pc.utf8_rtrim(words, characters=TAIL), words)
        tail = pc.if_else(tailed, pc.replace_substring_regex(words, f"(?s)^.*{CORE_END}", ""), "")
        coded = pa.concat_arrays([core, tail]).dictionary_encode()
        ids, sizes = _gather(self._look_up(coded.dictionary.to_pylist()), coded.indices.to_numpy().reshape(2, -1).T.ravel())
        return ids, sizes.reshape(-1, 2).sum(axis=1)

    def encode_column(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after the other, and how many each text has; nulls are empty."""
        texts = texts.fill_null("")
        marked = np.zeros(len(texts), bool)
        for head in self._heads:
            marked |= pc.match_substring(texts, head).to_numpy(zero_copy_only=False)
        if not marked.any():
            return self._by_words(texts)
        ids, counts = self._by_words(pc.if_else(pa.array(marked), "", texts))
        parts = np.split(ids, np.cumsum(counts)[:-1])
        for k in np.flatnonzero(marked):
            parts[k] = self._ids(texts[int(k)].as_py())
        return np.concatenate(parts), np.array([len(p) for p in parts])

    def _by_words(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        odd = pc.any(pc.match_substring_regex(texts, f"[{''.join(NOT_BLANK)}]")).as_py()
        lists = pc.split_pattern(texts, " ") if odd else pc.utf8_split_whitespace(texts)
        coded = lists.flatten().dictionary_encode()
        codes = coded.indices.to_numpy(zero_copy_only=False)
        ids, lengths = _gather(self._distinct(coded.dictionary), codes)
        ends = np.cumsum(lengths)
        until = np.concatenate([[0], ends])[np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False))]
        return ids, np.diff(until, prepend=0)

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text."""
        ids, counts = self.encode_column(pa.array(texts, pa.string()))
        return [part.tobytes() for part in np.split(ids, np.cumsum(counts)[:-1])] if texts else []


@lru_cache(maxsize=2)
def word_encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


def _cut(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Runs of rows of at most ``CALL_CHARACTERS`` characters, or one longer row."""
    run = np.cumsum(pc.utf8_length(batch.column(1)).fill_null(0).to_numpy(zero_copy_only=False))
    begin = 0
    while begin < batch.num_rows:
        before = run[begin - 1] if begin else 0
        stop = max(begin + 1, int(np.searchsorted(run, before + CALL_CHARACTERS, side="right")))
        yield batch.slice(begin, stop - begin)
        begin = stop


def tokenise(docs: DataFrame, tokenizer_path: str, end_id: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, part, local_start, doc_tokens, ids`` (binary), one row a document, each ended by ``end_id``."""
    names = [id_col, "part", "local_start", "doc_tokens", "ids"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part, at = word_encoder(tokenizer_path), TaskContext.get().partitionId(), 0
        for whole in batches:
            for batch in _cut(whole):
                ids, counts = encoder.encode_column(batch.column(1))
                ids = np.insert(ids, np.cumsum(counts), end_id).astype("<u4", copy=False)
                sizes = (counts + 1).astype(np.int64)
                ends = np.cumsum(sizes)
                cuts = pa.py_buffer(np.concatenate([[0], ends * 4]).astype(np.int32))
                held = pa.Array.from_buffers(pa.binary(), len(sizes), [None, cuts, pa.py_buffer(ids)])
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).cast(pa.int64()), pa.array(np.full(len(sizes), part, np.int32)), pa.array(at + ends - sizes), pa.array(sizes), held],
                    names=names,
                )
                at += int(ends[-1])
        give_back()

    schema = f"`{id_col}` bigint, part int, local_start bigint, doc_tokens bigint, ids binary"
    return docs.select(id_col, text_col).mapInArrow(run, schema)


def pack(
    docs: DataFrame,
    tokenizer_path: str,
    window: int = 2048,
    end_id: int = 1,
    id_col: str = "doc_id",
    text_col: str = "text",
    keep_ids: bool = True,
) -> DataFrame:
    """One row a piece: ``id_col, start, length, doc_tokens, sequence_id, offset, continued, continues`` and ``ids`` or ``ids_crc32``.

    ``start`` counts the document's ids before the piece, ``offset`` those of the sequence;
    ``continued`` and ``continues`` mark pieces that a cut precedes or follows. Null and
    empty texts are one ``end_id``. Documents follow each other in the order of the input's
    partitions and rows; repeated rows and ids, and null ids, are packed as they come. Columns of other names,
    also those that the result uses, are not read. A very long text becomes many pieces. An empty table has none. ``window`` must be positive.
    """
    if window < 1:
        raise ValueError("window must be positive")
    written = materialise(tokenise(docs, tokenizer_path, end_id, id_col, text_col), "packing-ids")
    # one row per input partition; its size is set by the partition count
    totals = written.groupBy("part").agg(F.sum("doc_tokens").alias("tokens"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("part", F.coalesce(F.sum("tokens").over(before), F.lit(0)).alias("__before"))
    placed = written.join(F.broadcast(offsets), "part").withColumn("__at", F.col("__before") + F.col("local_start"))
    first, last = F.expr(f"__at div {window}"), F.expr(f"(__at + doc_tokens - 1) div {window}")
    pieces = placed.select("*", F.explode(F.sequence(first, last)).alias("sequence_id"))
    begin = F.greatest(F.col("__at"), F.col("sequence_id") * window)
    stop = F.least(F.col("__at") + F.col("doc_tokens"), (F.col("sequence_id") + 1) * window)
    start, length = begin - F.col("__at"), stop - begin
    own = F.substring("ids", (start * 4 + 1).cast("int"), (length * 4).cast("int"))
    return pieces.select(
        id_col,
        start.alias("start"),
        length.alias("length"),
        own.alias("ids") if keep_ids else F.crc32(own).alias("ids_crc32"),
        "doc_tokens",
        "sequence_id",
        (begin - F.col("sequence_id") * window).alias("offset"),
        (start > 0).alias("continued"),
        (start + length < F.col("doc_tokens")).alias("continues"),
    )
