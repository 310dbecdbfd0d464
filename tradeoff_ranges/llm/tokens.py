"""Exact tokenizer output for whole batches: split once, encode every distinct word once.

A byte-pair tokenizer works inside pre-tokens, so the ids of a text are the ids of its
pre-tokens in order. The library itself encodes each distinct pre-token, once in a worker;
a table from the pre-token's hash to its characters and ids does the rest in NumPy. Texts
that hold a special token's string go to the library whole.
"""

from __future__ import annotations

import os
import unicodedata
from functools import lru_cache

import numpy as np

from . import textvec as tv
from .hashtable import HashTable

MAX_WORDS = 1 << 20  # a worker's table starts afresh beyond that


def default_path(name: str) -> str:
    from tradeoff_ranges import _tokenizer_assets

    return _tokenizer_assets.path(name)


@lru_cache(4)
def library(path: str):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


def special_strings(path: str) -> list[str]:
    return [t.content for t in library(path).get_added_tokens_decoder().values()]


def _appended(ends: np.ndarray, pool: np.ndarray, n: int, parts: list) -> tuple[np.ndarray, np.ndarray]:
    """``parts`` put after the n parts that the pool holds; the arrays grow by doubling."""
    sizes = np.array([len(x) for x in parts])
    used = int(ends[n])
    while n + len(parts) + 1 > len(ends):
        ends = np.append(ends, np.zeros(len(ends), np.int64))
    while used + sizes.sum() > len(pool):
        pool = np.append(pool, np.zeros(len(pool), np.uint32))
    ends[n + 1 : n + 1 + len(parts)] = used + np.cumsum(sizes)
    pool[used : used + sizes.sum()] = np.concatenate([np.asarray(x, np.uint32) for x in parts])
    return ends, pool


class WordIds:
    """Ids of pre-tokens. Row r has ids pool[at[r]:at[r + 1]] and the characters
    chars[spelt[r]:spelt[r + 1]]; a hash only proposes a row, the characters decide."""

    def __init__(self, path: str):
        self.path = path
        self.clear()

    def clear(self) -> None:
        self.table, self.n, self.same_hash = HashTable(), 0, {}
        self.at, self.pool = np.zeros(1 << 16, np.int64), np.zeros(1 << 18, np.uint32)
        self.spelt, self.chars = np.zeros(1 << 16, np.int64), np.zeros(1 << 18, np.uint32)

    def _add(self, words: list[np.ndarray]) -> np.ndarray:
        """Rows for new words, encoded by the library."""
        got = library(self.path).encode_batch([w.tobytes().decode("utf-32-le", "surrogatepass") for w in words], add_special_tokens=False)
        n = self.n
        self.n += len(words)
        self.at, self.pool = _appended(self.at, self.pool, n, [x.ids for x in got])
        self.spelt, self.chars = _appended(self.spelt, self.chars, n, words)
        return np.arange(n, self.n)

    def rows(self, codes: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        if self.n > MAX_WORDS:
            self.clear()
        h = tv.span_hash(codes, starts, ends)
        h[h == 0] = 1
        found = self.table.find(h)
        new = np.flatnonzero(found < 0)
        if len(new):
            keys, first = np.unique(h[new], return_index=True)
            self.table.add(keys, self._add([codes[starts[i] : ends[i]] for i in new[first].tolist()]))
            found[new] = self.table.find(h[new])
        for i in np.flatnonzero(~self._spelt_so(codes, starts, ends, found)).tolist():  # another word of equal hash
            word = codes[starts[i] : ends[i]]
            key = word.tobytes()
            if key not in self.same_hash:
                self.same_hash[key] = int(self._add([word])[0])
            found[i] = self.same_hash[key]
        return found

    def _spelt_so(self, codes: np.ndarray, starts: np.ndarray, ends: np.ndarray, rows: np.ndarray) -> np.ndarray:
        """Whether each span has the characters of its row."""
        size = ends - starts
        same = self.spelt[rows + 1] - self.spelt[rows] == size
        at = np.flatnonzero(same & (size > 0))
        if len(at):
            begins = np.concatenate([[0], np.cumsum(size[at])[:-1]])
            step = np.arange(begins[-1] + size[at[-1]])
            equal = codes[np.repeat(starts[at] - begins, size[at]) + step] == self.chars[np.repeat(self.spelt[rows[at]] - begins, size[at]) + step]
            same[at] = np.logical_and.reduceat(equal, begins)
        return same

    def sizes(self, rows: np.ndarray) -> np.ndarray:
        return self.at[rows + 1] - self.at[rows]

    def flat(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows end to end, and where each row's begin (one more than rows)."""
        n = self.sizes(rows)
        ends = np.zeros(len(rows) + 1, np.int64)
        np.cumsum(n, out=ends[1:])
        return self.pool[np.repeat(self.at[rows] - ends[:-1], n) + np.arange(ends[-1])], ends


@lru_cache(4)
def word_ids(path: str) -> WordIds:
    return WordIds(path)


def contraction_length(codes: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """For apostrophes that begin 's 't 'm 'd (2) or 're 've 'll (3) inside one text; else 0."""
    out = np.zeros(len(codes), np.uint8)
    at = np.flatnonzero(codes == 39)
    if not len(at):
        return out
    left = offsets[np.searchsorted(offsets, at, "right")] - at
    padded = np.concatenate([codes, np.zeros(3, codes.dtype)])
    a, b = padded[at + 1], padded[at + 2]
    two = (left >= 2) & np.isin(a, [ord(x) for x in "stmd"])
    three = (left >= 3) & (((a == ord("r")) & (b == ord("e"))) | ((a == ord("v")) & (b == ord("e"))) | ((a == ord("l")) & (b == ord("l"))))
    out[at[two]], out[at[three]] = 2, 3
    return out


def lower_words(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Pre-tokens of the lower-case word tokenizer: codes, text offsets, starts, ends.

    Texts are composed and put in lower case letter by letter. A pre-token is a run of
    letters, a single number sign, a run of other signs, or a contraction; white space goes."""
    codes, offsets = tv.encode([unicodedata.normalize("NFC", t).replace("Σ", "σ").lower() for t in texts])
    kind = tv.char_class()[codes].copy()
    kind[kind == tv.MARK] = tv.OTHER
    new = np.zeros(len(codes) + 1, bool)
    new[tv.run_starts(kind, offsets)] = True
    new[:-1] |= kind == tv.NUMBER
    new[-1] = True
    length = contraction_length(codes, offsets)
    at = np.flatnonzero(length)
    at = at[new[at] & new[at + 1]]  # the apostrophe stands alone before its letters
    new[at + 1] = False
    new[at + length[at]] = True
    starts = np.flatnonzero(new[:-1])
    ends = np.append(starts[1:], len(codes))
    keep = kind[starts] != tv.SPACE
    return codes, offsets, starts[keep], ends[keep]


def encode_lower(texts: list[str], path: str) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all texts end to end and their offsets, as the library gives them."""
    special = special_strings(path)
    odd = {i for i, t in enumerate(texts) if "<|" in t and any(s in t for s in special)}
    codes, offsets, starts, ends = lower_words([("" if i in odd else t) for i, t in enumerate(texts)])
    words = word_ids(path)
    flat, at = words.flat(words.rows(codes, starts, ends))
    bounds = at[np.searchsorted(starts, offsets)]
    if not odd:
        return flat, bounds
    parts = [np.array(library(path).encode(t, add_special_tokens=False).ids, np.uint32) if i in odd else flat[bounds[i] : bounds[i + 1]] for i, t in enumerate(texts)]
    return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(p) for p in parts])])
