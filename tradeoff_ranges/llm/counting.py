"""Token counts by finite-state transducers.

Two deterministic transducers are composed. The first, over characters, is the splitting
rule of the byte-level tokenizer: eight states over sixteen symbols (the class of a
character, what follows it, whether a text begins). Texts are read in chunks of 64
characters, all chunks at once: for every chunk the map from each state before it to the
state after it; these maps compose, and a parallel prefix scan of compositions gives each
chunk its first state. A second reading then yields where pre-tokens begin. Each beginning
sets the second transducer to its first state: that is the vocabulary (``transducer``), over
bytes, whose transitions carry the change of the token count. Their sum is the count; no
text is encoded by the library but those that hold the string of a special token.

Defined results: null and empty texts have 0 tokens; special strings count as the library
counts them; long texts and pre-tokens are read whole; repeated rows count each; an empty
table gives an empty one; further columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .tokens import contraction_length, default_path, library, special_strings
from .transducer import transducer

VOCABULARY, LIMIT = "byte_bpe_50k.json", 512
CHUNK = 64
FRESH, LETTERS, NUMBERS, OTHERS, BLANKS, JOINING, ONE_MORE, TWO_MORE = range(8)
S_LETTER, S_NUMBER, S_OTHER, S_LAST_SPACE, S_LAST_BLANK, S_BLANK, S_SHORT, S_LONG = range(8)
BEGIN = 8  # added to the symbol of a text's first character


def compile_splitter() -> tuple[np.ndarray, np.ndarray]:
    """Next state and whether a pre-token begins, per state and symbol."""
    go, new = np.zeros((8, 16), np.uint8), np.ones((8, 16), bool)
    for state in range(8):
        run = {S_LETTER: LETTERS, S_NUMBER: NUMBERS, S_OTHER: OTHERS, S_LAST_SPACE: JOINING, S_LAST_BLANK: FRESH, S_BLANK: BLANKS, S_SHORT: ONE_MORE, S_LONG: TWO_MORE}
        if state in (OTHERS, JOINING):  # there an apostrophe is a sign like others
            run[S_SHORT] = run[S_LONG] = OTHERS
        for symbol, to in run.items():
            go[state, symbol] = to
            same = to == state and to in (LETTERS, NUMBERS, OTHERS, BLANKS)
            joins = state == JOINING and to in (LETTERS, NUMBERS, OTHERS)
            new[state, symbol] = not (same or joins)
        if state in (ONE_MORE, TWO_MORE):  # the letters of a contraction
            go[state, S_LETTER], new[state, S_LETTER] = (FRESH if state == ONE_MORE else ONE_MORE), False
    go[:, BEGIN:], new[:, BEGIN:] = go[FRESH, :BEGIN], new[FRESH, :BEGIN]
    return go, new


GO, NEW = compile_splitter()


def symbols(codes: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    kind = tv.char_class()[codes]
    out = np.array([S_OTHER, S_LETTER, S_NUMBER, S_BLANK, S_OTHER], np.uint8)[kind]
    blank = kind == tv.SPACE
    solid_next = np.append(~blank[1:], False)
    solid_next[offsets[1:][offsets[1:] > 0] - 1] = False
    last = blank & solid_next
    out[last] = np.where(codes[last] == 32, S_LAST_SPACE, S_LAST_BLANK)
    length = contraction_length(codes, offsets)
    out[length == 2], out[length == 3] = S_SHORT, S_LONG
    out[offsets[:-1][np.diff(offsets) > 0]] += BEGIN
    return out


def scan(maps: np.ndarray) -> np.ndarray:
    """Composition of maps 0..i for each i: log2(n) rounds over all maps at once."""
    maps, step = maps.copy(), 1
    while step < len(maps):
        maps[step:] = np.take_along_axis(maps[step:], maps[:-step], 1)
        step *= 2
    return maps


def token_starts(symbol: np.ndarray, go: np.ndarray = GO, new: np.ndarray = NEW, chunk: int = CHUNK) -> np.ndarray:
    """Whether a pre-token begins, per character."""
    n, states, width = len(symbol), len(go), go.shape[1]
    flat_go, flat_new = go.ravel(), new.ravel()
    grid = np.zeros(-(-n // chunk) * chunk, np.uint8)
    grid[:n] = symbol
    columns = np.ascontiguousarray(grid.reshape(-1, chunk).T).astype(np.int16)
    maps = np.tile(np.arange(states, dtype=np.uint8), (columns.shape[1], 1))
    for c in columns:
        maps = flat_go[maps * np.int16(width) + c[:, None]]
    state = np.zeros(columns.shape[1], np.uint8)
    state[1:] = scan(maps.astype(np.int64))[:-1, 0]
    out = np.empty((chunk, columns.shape[1]), bool)
    for k, c in enumerate(columns):
        at = state * np.int16(width) + c
        out[k], state = flat_new[at], flat_go[at]
    return out.T.ravel()[:n]


def count_texts(texts: list[str], path: str) -> np.ndarray:
    special = special_strings(path)
    odd = [i for i, t in enumerate(texts) if "<|" in t and any(s in t for s in special)]
    skip = set(odd)
    codes, offsets = tv.encode([("" if i in skip else t) for i, t in enumerate(texts)])
    out = np.zeros(len(texts), np.int64)
    if len(codes):
        starts = np.flatnonzero(token_starts(symbols(codes, offsets)))
        byte_at = np.zeros(len(codes) + 1, np.int64)
        np.cumsum(1 + (codes >= 0x80).astype(np.int64) + (codes >= 0x800) + (codes >= 0x10000), out=byte_at[1:])
        data = np.frombuffer(codes.tobytes().decode("utf-32-le").encode(), np.uint8)
        total = np.zeros(len(starts) + 1, np.int64)
        np.cumsum(transducer(path).counts(data, byte_at[starts], byte_at[np.append(starts[1:], len(codes))]), out=total[1:])
        total = total[np.searchsorted(starts, offsets)]
        out = total[1:] - total[:-1]
    for i in odd:
        out[i] = len(library(path).encode(texts[i], add_special_tokens=False).ids)
    return out


def count(docs: DataFrame, path: str | None = None, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit."""
    path = path or default_path(VOCABULARY)

    def run(batches):
        for batch in batches:
            texts = tv.text_column(batch, "text")
            n = np.concatenate([np.zeros(0, np.int64), *(count_texts(texts[a:b], path) for a, b in tv.spans_by_size([len(t) for t in texts]))])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n), pa.array(n > limit)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    rows = docs.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), "text")
    return rows.mapInArrow(run, f"doc_id {kind}, n_bytes long, n_tokens long, over_limit boolean")
