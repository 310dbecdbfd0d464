"""A byte-pair vocabulary as a deterministic transducer that emits token counts.

Byte-pair merging has two properties that make it finite-state: the tokens of a prefix are
the first tokens of the whole but for a bounded rest, and a sequence of tokens is what
merging gives exactly if every two neighbours are what merging gives for the two alone.
So after each byte exactly one token can be the last one: one that ends here, whose own
start is known to be reached, and that goes with the token before it.

A state holds all that later bytes can depend on: each start from which a vocabulary entry
may still be growing, as its node in the trie of entries, the token that ends there and
the tokens up to there relative to now. Both the trie and the length of entries bound
the states. A transition carries the change of the token count that its byte makes, so the
sum along a word is the word's count. Transitions are determinised where they are first
taken and kept in one array; words are read side by side, a byte of every word at a step.
"""

from __future__ import annotations

import json
from functools import lru_cache

import numpy as np

from . import textvec as tv
from .hashtable import HashTable

MAX_STATES = 1 << 18  # beyond that the states met so far are forgotten and found again
DENSE = 1 << 15  # the states met first, mostly the common ones, have a full row of transitions
SHIFT, ZERO = 8, 128  # a transition is (next state << SHIFT) + change + ZERO
ALONE = 256  # bytes after which a word is read on its own
START, NEVER = -1, 1 << 30


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in byte-level vocabularies."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]  # fixed values: bytes that stand for themselves
    rest = iter(range(0x100, 0x200))
    return [chr(b) if b in set(shown) else chr(next(rest)) for b in range(256)]


class CountTransducer:
    """Token counts of pre-tokens (byte strings) of a byte-level BPE vocabulary file."""

    def __init__(self, path: str):
        spec = json.load(open(path, encoding="utf-8"))
        model, split = spec["model"], spec["pre_tokenizer"] or {}
        plain = not any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges"))
        if model["type"] != "BPE" or not plain or spec["normalizer"] or split.get("type") != "ByteLevel" or split.get("add_prefix_space") or not split.get("use_regex"):
            raise ValueError("needs a plain byte-level BPE vocabulary")
        byte_of = {c: b for b, c in enumerate(byte_letters())}
        vocab = model["vocab"]
        entries = {i: bytes(byte_of[c] for c in s) for s, i in vocab.items()}
        #: Right and left edge of each token's merge tree: (token, rank of the merge that takes it), from the byte up.
        self.right: dict[int, tuple] = {i: ((i, NEVER),) for i, b in entries.items() if len(b) == 1}
        self.left = dict(self.right)
        self.merges: dict[tuple[int, int], int] = {}
        self.trie: list[dict[int, int]] = [{}]
        self.token_at: list[int | None] = [None]
        pairs = (m.split(" ") if isinstance(m, str) else m for m in model["merges"])
        named = [(vocab[a], vocab[b], vocab[a + b]) for a, b in pairs]
        for rank, (a, b, _) in enumerate(named):
            self.merges[a, b] = rank
        for i in list(self.right):
            self._enter(i, entries[i])
        for rank, (a, b, whole) in enumerate(named):
            # an entry that merging its own bytes doesn't give is a token of no text
            if whole not in self.right and a in self.right and b in self.right and self._crossing(a, b) == (rank, a, b):
                self.right[whole] = (*self.right[b][:-1], (b, rank), (whole, NEVER))
                self.left[whole] = (*self.left[a][:-1], (a, rank), (whole, NEVER))
                self._enter(whole, entries[whole])
        self.clear()

    def clear(self) -> None:
        self.states: list[tuple] = []
        self.number: dict[tuple, int] = {}
        self.fits: dict[tuple[int, int], bool] = {}
        self.go = np.full(DENSE * 256, -1, np.int32)
        self.further = HashTable()
        self._state(((0, START, 0),))

    def _state(self, key: tuple) -> int:
        if key not in self.number:
            self.number[key] = len(self.states)
            self.states.append(key)
        return self.number[key]

    def _enter(self, token: int, entry: bytes) -> None:
        node = 0
        for x in entry:
            if x not in self.trie[node]:
                self.trie[node][x] = len(self.trie)
                self.trie.append({})
                self.token_at.append(None)
            node = self.trie[node][x]
        self.token_at[node] = token

    def _crossing(self, left: int, right: int) -> tuple[int, int, int] | None:
        """The first merge over the border of two tokens' bytes: its rank and its parts.
        Ranks are the order of time; a part must not have been taken by its own side before."""
        a, b, i, j = self.right[left], self.left[right], 0, 0
        while True:
            (u, u_until), (v, v_until) = a[i], b[j]
            rank = self.merges.get((u, v))
            if rank is not None and rank < u_until and rank <= v_until:  # of equal merges the leftmost comes first
                return rank, u, v
            if u_until <= v_until:
                if u_until == NEVER:
                    return None
                i += 1
            else:
                j += 1

    def _neighbours(self, left: int, right: int) -> bool:
        if left == START:
            return True
        known = self.fits.get((left, right))
        if known is None:
            known = self.fits[left, right] = self._crossing(left, right) is None
        return known

    def _compile(self, state: int, byte: int) -> int:
        grown, last, count = [], None, 0
        for node, before, tokens in self.states[state]:
            child = self.trie[node].get(byte)
            if child is None:
                continue
            token = self.token_at[child]
            if last is None and token is not None and self._neighbours(before, token):
                last, count = token, tokens + 1
            if self.trie[child]:
                grown.append((child, before, tokens))
        if last is None:
            raise ValueError("a byte outside the vocabulary")
        if not -ZERO <= count < ZERO:
            raise OverflowError("an entry too long for this table")
        key = (*((node, before, tokens - count) for node, before, tokens in grown), (0, last, 0))
        return (self._state(key) << SHIFT) + count + ZERO

    def _known(self, at: np.ndarray) -> np.ndarray:
        """Transitions by state * 256 + byte, -1 where none is compiled yet."""
        near = at < len(self.go)
        if near.all():
            return self.go[at]
        out = np.empty(len(at), np.int64)
        out[near] = self.go[at[near]]
        out[~near] = self.further.find(tv.mix(at[~near].astype(np.uint64) + np.uint64(1)))
        return out

    def _step(self, at: np.ndarray) -> np.ndarray:
        to = self._known(at)
        if (to < 0).any():
            new = np.unique(at[to < 0])
            made = np.array([self._compile(a >> 8, a & 255) for a in new.tolist()], np.int64)
            near = new < len(self.go)
            self.go[new[near]] = made[near]
            self.further.add(tv.mix(new[~near].astype(np.uint64) + np.uint64(1)), made[~near])
            to = self._known(at)
        return to

    def counts(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Tokens of each word data[start:end] (bytes)."""
        if len(self.states) > MAX_STATES:
            self.clear()
        order = np.argsort(starts - ends, kind="stable")  # longest first: the words still read are the first ones
        at, size = starts[order], (ends - starts)[order]
        state, total = np.zeros(len(order), np.int64), np.zeros(len(order), np.int64)
        live = np.searchsorted(-size, -np.arange(1, min(ALONE, int(size[0]) if len(size) else 0) + 1), "right")
        for k, n in enumerate(live.tolist()):
            to = self._step(state[:n] * 256 + data[at[:n] + k])
            state[:n] = to >> SHIFT
            total[:n] += (to & 255) - ZERO
        for i in np.flatnonzero(size > ALONE).tolist():
            total[i] += self._alone(int(state[i]), data[at[i] + ALONE : at[i] + size[i]].tobytes())
        out = np.empty_like(total)
        out[order] = total
        return out

    def _alone(self, state: int, rest: bytes) -> int:
        """The rest of one long word, with a cache of its own transitions."""
        total, own = 0, {}
        for byte in rest:
            to = own.get((state, byte))
            if to is None:
                if len(self.states) > 2 * MAX_STATES:
                    key, own = self.states[state], {}
                    self.clear()
                    state = self._state(key)
                to = own[state, byte] = self._compile(state, byte)
            total += (to & 255) - ZERO
            state = to >> SHIFT
        return total


@lru_cache(2)
def transducer(path: str) -> CountTransducer:
    return CountTransducer(path)
