"""Byte-level BPE through a sentencepiece model that is written straight from the ranks.

The ranks of a vocabulary become a sentencepiece BPE model without training: every
byte sequence is spelled with one printable character a byte, its score is the
negative rank, and normalisation is the identity. Sentencepiece merges the
neighbouring pair whose piece scores highest, leftmost first, which is the merge of
lowest rank; so a pre-token, spelled in mapped bytes, gets the ids of the ranks.

Piece order in the model: ``<unk>``, then the pieces by rank. A piece's rank is its
id less one.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark import SparkFiles
from pyspark.sql import DataFrame

#: Pre-tokens that a worker remembers at most; the rest is encoded again.
CACHE_ENTRIES = 250_000
#: Longer pre-tokens are not remembered.
CACHE_LENGTH = 64


def byte_alphabet() -> list[str]:
    """A printable character for each byte: itself where it is visible Latin-1, else from 256 on."""
    shown = set(range(33, 127)) | set(range(161, 173)) | set(range(174, 256))
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines if x.strip())}


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _field(number: int, value: int | float | bytes) -> bytes:
    """A protobuf field: integers as varints, floats as fixed32, bytes with their length."""
    if isinstance(value, bytes):
        return _varint(number << 3 | 2) + _varint(len(value)) + value
    if isinstance(value, float):
        return _varint(number << 3 | 5) + struct.pack("<f", value)
    return _varint(number << 3) + _varint(value)


# Field numbers and enum values of the public sentencepiece_model.proto.
MODEL_PIECES, MODEL_TRAINER, MODEL_NORMALIZER = 1, 2, 3
PIECE_TEXT, PIECE_SCORE, PIECE_TYPE = 1, 2, 3
TYPE_NORMAL, TYPE_UNKNOWN = 1, 2
TRAINER_MODEL_TYPE, TRAINER_VOCAB_SIZE, TRAINER_BYTE_FALLBACK = 3, 4, 35
TRAINER_UNK_ID, TRAINER_BOS_ID, TRAINER_EOS_ID, TRAINER_PAD_ID = 40, 41, 42, 43
TRAINER_TYPE_BPE = 2
NORMALIZER_NAME, NORMALIZER_DUMMY_PREFIX, NORMALIZER_EXTRA_SPACES, NORMALIZER_ESCAPE_SPACES = 1, 3, 4, 5
MINUS_ONE = (1 << 64) - 1


def serialise_model(ranks: dict[bytes, int]) -> bytes:
    """The model of dense ranks ``0..n-1`` as bytes that SentencePieceProcessor loads."""
    pieces = sorted(ranks, key=ranks.get)
    if [ranks[p] for p in pieces] != list(range(len(pieces))):
        raise ValueError("ranks must be dense")
    letters = byte_alphabet()
    unknown = _field(PIECE_TEXT, b"<unk>") + _field(PIECE_SCORE, 0.0) + _field(PIECE_TYPE, TYPE_UNKNOWN)
    model = [_field(MODEL_PIECES, unknown)]
    for rank, piece in enumerate(pieces):
        spelled = "".join(letters[b] for b in piece).encode()
        model.append(_field(MODEL_PIECES, _field(PIECE_TEXT, spelled) + _field(PIECE_SCORE, -float(rank)) + _field(PIECE_TYPE, TYPE_NORMAL)))
    trainer = b"".join(
        _field(k, v)
        for k, v in (
            (TRAINER_MODEL_TYPE, TRAINER_TYPE_BPE),
            (TRAINER_VOCAB_SIZE, len(pieces) + 1),
            (TRAINER_BYTE_FALLBACK, 0),
            (TRAINER_UNK_ID, 0),
            (TRAINER_BOS_ID, MINUS_ONE),
            (TRAINER_EOS_ID, MINUS_ONE),
            (TRAINER_PAD_ID, MINUS_ONE),
        )
    )
    normalizer = _field(NORMALIZER_NAME, b"identity") + b"".join(
        _field(k, 0) for k in (NORMALIZER_DUMMY_PREFIX, NORMALIZER_EXTRA_SPACES, NORMALIZER_ESCAPE_SPACES)
    )
    return b"".join(model) + _field(MODEL_TRAINER, trainer) + _field(MODEL_NORMALIZER, normalizer)


class Codec:
    """Encoder and decoder of one vocabulary, for one process."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        import regex
        import sentencepiece

        self._model = sentencepiece.SentencePieceProcessor()
        self._model.LoadFromSerializedProto(serialise_model(ranks))
        self._find = regex.compile(pattern).findall
        self._letters = {b: c for b, c in enumerate(byte_alphabet())}
        self._bytes = [b""] * len(ranks)
        for piece, rank in ranks.items():
            self._bytes[rank] = piece
        self._known: dict[str, tuple[int, ...]] = {}

    def _spelled(self, token: str) -> str:
        return token.encode().decode("latin-1").translate(self._letters)

    def encode(self, text: str) -> list[int]:
        """Ids of the whole text, each pre-token on its own."""
        known, out = self._known, []
        add = out.extend
        tokens = self._find(text)
        fresh = [t for t in dict.fromkeys(tokens) if t not in known]
        own = {}
        if fresh:
            ids = self._model.EncodeAsIds([self._spelled(t) for t in fresh], num_threads=1)
            if len(known) + len(fresh) > CACHE_ENTRIES:
                known.clear()
                own = {}
                fresh_again = [t for t in dict.fromkeys(tokens) if t not in set(fresh)]
                if fresh_again:
                    fresh += fresh_again
                    ids += self._model.EncodeAsIds([self._spelled(t) for t in fresh_again], num_threads=1)
            for t, x in zip(fresh, ids, strict=True):
                (known if len(t) <= CACHE_LENGTH else own)[t] = tuple(i - 1 for i in x)
        for t in tokens:
            add(known[t] if t in known else own[t])
        return out

    def decode(self, ids: list[int]) -> bytes:
        """The bytes that the ids stand for."""
        return b"".join(map(self._bytes.__getitem__, ids))


@lru_cache(maxsize=2)
def codec(path: str, pattern: str) -> Codec:
    """One codec a worker process, kept between tasks."""
    return Codec(read_ranks(path), pattern)


def _local(path: str, shipped: bool) -> str:
    return SparkFiles.get(path.rsplit("/", 1)[-1]) if shipped else path


def encode_documents(
    docs: DataFrame,
    ranks_path: str,
    pattern: str,
    id_col: str = "doc_id",
    text_col: str = "text",
    output: str = "ids",
    shipped: bool = False,
) -> DataFrame:
    """Encode every whole text and decode its ids again, in one narrow pass.

    ``output='ids'``: ``id_col, ids array<int>, decoded string``; ``output='digest'``:
    ``id_col, n_tokens, ids_sha256, decoded_sha256``. ``ranks_path`` is a file that every
    worker can open; with ``shipped`` it was added by ``SparkContext.addFile``.
    Null and empty texts have no ids and decode to nothing. Ids may be null, repeat or
    tie; each row stands for itself. Other columns are not read.
    """
    kind = {"ids": f"`{id_col}` bigint, ids array<int>, decoded string", "digest": f"`{id_col}` bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string"}[output]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = codec(_local(ranks_path, shipped), pattern)
        for batch in batches:
            rows: list[tuple] = []
            for text in batch.column(1):
                ids = coder.encode(text.as_py() or "")
                back = coder.decode(ids)
                if output == "ids":
                    rows.append((ids, back.decode("utf-8")))
                else:
                    digest = hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
                    rows.append((len(ids), digest, hashlib.sha256(back).hexdigest()))
            types = [pa.list_(pa.int32()), pa.string()] if output == "ids" else [pa.int64(), pa.string(), pa.string()]
            columns = list(zip(*rows, strict=True)) if rows else [[] for _ in types]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).cast(pa.int64()), *[pa.array(c, t) for c, t in zip(columns, types, strict=True)]],
                names=[f.strip().split(" ")[0].strip("`") for f in kind.split(",")],
            )

    return docs.select(id_col, text_col).mapInArrow(run, kind)
