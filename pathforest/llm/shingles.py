"""Sets of hashed five-word shingles, computed for many texts at once in numpy.

Words are runs of anything but the six ASCII blanks, with A-Z in lower case. A word's
hash is a polynomial over a table of random 64-bit values for its bytes, taken from
running sums; a shingle's is a mixed sum of its words' hashes. Sets are sorted
unsigned 64-bit arrays: within one pair of texts, unequal shingles collide with a chance
near ``size**2 / 2**64``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

WORDS = 5
#: Texts are hashed in blocks of about this many bytes; a longer one is a block of its own.
BLOCK_BYTES = 1 << 19

_U = np.uint64
_rng = np.random.Generator(np.random.PCG64(20240229))
_BYTE = _rng.integers(0, 1 << 64, 256, dtype=np.uint64)
_SLOT = _rng.integers(0, 1 << 64, WORDS, dtype=np.uint64) | _U(1)
_BASE = _U(0x9E3779B97F4A7C15)
_BASE_INVERSE = _U(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_powers: dict[int, np.ndarray] = {}

_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
_BYTE[65:91] = _BYTE[97:123]


def _power(base: np.uint64, n: int) -> np.ndarray:
    """``base**0 .. base**(n-1)``, kept and grown as needed."""
    have = _powers.get(int(base))
    if have is None or len(have) < n:
        factors = np.full(max(n, 2 * BLOCK_BYTES), base, dtype=np.uint64)
        factors[0] = 1
        have = np.cumprod(factors, dtype=np.uint64)
        if n <= 2 * BLOCK_BYTES:
            _powers[int(base)] = have
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit (shifts and odd products)."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def _block(texts: list[bytes]) -> Iterator[np.ndarray]:
    raw = np.frombuffer(b" ".join(texts) + b" ", np.uint8)
    blank = _BLANK[raw]
    edges = np.flatnonzero(np.diff(np.concatenate(([True], blank))))
    starts, ends = edges[0::2], edges[1::2]
    sums = np.empty(len(raw) + 1, np.uint64)
    sums[0] = 0
    np.cumsum(_BYTE[raw] * _power(_BASE, len(raw)), out=sums[1:])
    words = mix((sums[ends] - sums[starts]) * _power(_BASE_INVERSE, len(raw))[starts] + (ends - starts).astype(np.uint64))
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    text_starts = np.concatenate(([0], np.cumsum(sizes + 1)))
    first = np.searchsorted(starts, text_starts)
    n = max(0, len(words) - WORDS + 1)
    whole = np.zeros(n, np.uint64)
    for k in range(WORDS):
        whole += words[k : k + n] * _SLOT[k]
    whole = mix(whole)
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a >= WORDS:
            part = np.sort(whole[a : b - WORDS + 1])
            keep = np.ones(len(part), bool)
            np.not_equal(part[1:], part[:-1], out=keep[1:])
            yield part[keep]
        elif b > a:
            short = np.sum(words[a:b] * _SLOT[: b - a], dtype=np.uint64) + _U(b - a)
            yield mix(np.array([short], np.uint64) ^ _BASE)
        else:
            yield np.zeros(0, np.uint64)


def shingle_sets(texts: list[str | None]) -> Iterator[np.ndarray]:
    """The sorted set of each text; null texts and texts without words have none."""
    block: list[bytes] = []
    size = 0
    for t in texts:
        raw = (t or "").encode()
        if block and size + len(raw) > BLOCK_BYTES:
            yield from _block(block)
            block, size = [], 0
        block.append(raw)
        size += len(raw) + 1
    if block:
        yield from _block(block)


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two sorted sets."""
    if len(a) > len(b):
        a, b = b, a
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    return int(np.count_nonzero(b[at] == a)) if len(b) else 0
