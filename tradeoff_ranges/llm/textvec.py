"""Whole batches of texts as NumPy arrays: characters, runs, word hashes, shingles.

A batch is the code points of many texts end to end plus the offset of every text.
All functions work on whole texts; batches are cut by characters, so that memory
stays bounded whatever the length of the texts (a single text is never cut).
"""

from __future__ import annotations

import sys
import unicodedata
from collections.abc import Iterator
from functools import lru_cache
from hashlib import blake2b

import numpy as np

OTHER, LETTER, NUMBER, SPACE, MARK = range(5)
BATCH_CHARS = 200_000
LONG_SPAN = 32
_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_FIRST, _SECOND = _U(0xBF58476D1CE4E5B9), _U(0x94D049BB133111EB)


@lru_cache(1)
def char_class() -> np.ndarray:
    """Class of every code point, by its Unicode general category."""
    kind = {"L": LETTER, "N": NUMBER, "M": MARK}
    out = np.fromiter((kind.get(unicodedata.category(chr(i))[0], OTHER) for i in range(sys.maxunicode + 1)), np.uint8, sys.maxunicode + 1)
    # White_Space property: fixed values
    for i in [*range(0x09, 0x0E), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]:
        out[i] = SPACE
    return out


@lru_cache(1)
def word_char() -> np.ndarray:
    c = char_class()
    return (c == LETTER) | (c == NUMBER) | (c == MARK)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = np.asarray(x, _U).copy()
    x ^= x >> _U(30)
    x *= _FIRST
    x ^= x >> _U(27)
    x *= _SECOND
    x ^= x >> _U(31)
    return x


@lru_cache(4)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = pow(_BASE, -1, 1 << 64)
    up, down = np.full(n, _BASE, _U), np.full(n, inverse, _U)
    up[0] = down[0] = 1
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    return _powers(1 << max(18, int(n).bit_length()))


def spans_by_size(sizes: list[int], limit: int = BATCH_CHARS) -> Iterator[tuple[int, int]]:
    """Ranges of rows of about ``limit`` characters in total, one row at least."""
    start = total = 0
    for i, n in enumerate(sizes):
        if i > start and total + n > limit:
            yield start, i
            start, total = i, 0
        total += n
    if start < len(sizes):
        yield start, len(sizes)


def encode(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points end to end, and offsets (one more than texts)."""
    offsets = np.zeros(len(texts) + 1, np.int64)
    np.cumsum([len(t) for t in texts], out=offsets[1:])
    codes = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), "<u4")
    return codes, offsets


def run_starts(classes: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Starts of the maximal runs of one class; a text's start begins a run."""
    if not len(classes):
        return np.zeros(0, np.int64)
    new = np.empty(len(classes), bool)
    new[0] = True
    np.not_equal(classes[1:], classes[:-1], out=new[1:])
    new[offsets[:-1][offsets[:-1] < len(classes)]] = True
    return np.flatnonzero(new)


def span_hash(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span of code points; equal spans, equal hashes."""
    if not len(starts):
        return np.zeros(0, _U)
    up, down = powers(len(codes))
    x = codes.astype(_U)
    x += _U(1)
    x *= up[: len(codes)]
    total = np.zeros(len(codes) + 1, _U)
    np.cumsum(x, out=total[1:])
    h = total[ends] - total[starts]
    h *= down[starts]
    h += (ends - starts).astype(_U)
    h = mix(h)
    for i in np.flatnonzero(ends - starts > LONG_SPAN).tolist():  # polynomials have equal values for some long spans
        h[i] = int.from_bytes(blake2b(codes[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    return h


def words(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the lower-case words (runs of letters, marks and digits) of all
    texts, and the offsets of every text's words."""
    codes, offsets = encode([t.lower() for t in texts])
    inside = word_char()[codes]
    starts = run_starts(inside, offsets)
    ends = np.append(starts[1:], len(codes))
    keep = inside[starts] if len(starts) else np.zeros(0, bool)
    starts, ends = starts[keep], ends[keep]
    return span_hash(codes, starts, ends), np.searchsorted(starts, offsets)


def roll(h: np.ndarray, width: int) -> np.ndarray:
    """Hashes of all ``width`` neighbouring word hashes; those that cross texts are for the caller to skip."""
    out = np.zeros(max(0, len(h) - width + 1), _U)
    for i in range(width):
        out *= _U(_BASE)
        out += h[i : i + len(out)]
    return mix(out)


def shingles(texts: list[str], width: int = 5) -> list[np.ndarray]:
    """Sorted distinct hashes of each text's ``width``-word shingles. A text of fewer
    words, one at least, has one shingle of all its words; without words, none."""
    h, offsets = words(texts)
    out: list[np.ndarray] = []
    rolled = roll(h, width)
    for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
        if b - a >= width:
            out.append(np.unique(rolled[a : b - width + 1]))
        elif b > a:
            total = 0
            for x in h[a:b].tolist():
                total = (total * _BASE + x) & 0xFFFFFFFFFFFFFFFF
            out.append(mix(np.array([total ^ (b - a)], _U)))
        else:
            out.append(np.zeros(0, _U))
    return out


def text_column(batch, name: str) -> list[str]:
    """A column of an Arrow batch as strings; null becomes empty."""
    return [x or "" for x in batch.column(batch.schema.get_field_index(name)).to_pylist()]
