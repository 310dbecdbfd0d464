"""Benchmark decontamination: which test items lie inside which documents.

Items and documents are sets of five-word shingles; an item of q shingles is found in a
document that contains at least ``threshold`` of them. Items are partitioned by size, in
powers of two. The MinHash sketch of an item is its m smallest shingle hashes, m set by
its partition's largest size so that q - m < threshold * q for every item in it: a
document that contains enough of the item must hold one of these minima, whatever its own
length. (Banding of whole-document signatures has no power here: the Jaccard similarity
of 30 shingles and a document of 20,000 is under 0.002.) Candidates are then verified by
the exact number of the item's shingles in the whole document.

The sketches travel to the tasks, not the documents: no shuffle. Items are taken in
blocks of about ``block_bytes`` of text; every block meets all documents. Where there are
several, each block's result is written before the next index is built, so one index at a
time is held by the driver and by executors.

Defined results: null, empty and shorter texts than five words match no longer item and are
not dropped for one; items below five words are searched with ``short`` only, as one run of all
their words; items that are null or without words are not searched; repeated rows and
repeated items are each reported; empty tables give an empty result; further columns are
not read by ``hits`` and pass through ``keep_clean``.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .scratch import dropped, saved

WIDTH = 5
FILTER_BITS = 20


@dataclass
class Index:
    item_ids: list
    sets: list[np.ndarray]
    minima: np.ndarray  # sorted
    owner: np.ndarray  # item number of each of the minima
    seen: np.ndarray  # by the top bits of the minima
    threshold: float
    short: dict[int, tuple[np.ndarray, np.ndarray]]  # by number of words: sorted runs, item numbers


def sketch_size(q: int, threshold: float) -> int:
    """Minima kept of a set of q shingles, by the upper end of its power-of-two class."""
    upper = 1 << (q - 1).bit_length()
    return min(q, upper - int(np.ceil(threshold * upper - 1e-9)) + 1)


def build(rows: list[tuple], threshold: float, short: bool = False) -> Index:
    ids, sets, runs = [], [], []
    for a, b in tv.spans_by_size([len(t) for _, t in rows]):
        h, at = tv.words([t for _, t in rows[a:b]])
        for (i, _), s, lo, hi in zip(rows[a:b], tv.shingles([t for _, t in rows[a:b]], WIDTH), at[:-1], at[1:], strict=True):
            n = int(hi - lo)
            if n >= WIDTH or short and n:
                ids.append(i)
                sets.append(s)
                runs.append((n, tv.roll(h[lo:hi], n)) if n < WIDTH else (WIDTH, s))
    kept = [s[: sketch_size(len(s), threshold)] if n == WIDTH else s[:0] for n, s in runs]
    owner = np.repeat(np.arange(len(kept)), [len(x) for x in kept])
    minima = np.concatenate([np.zeros(0, np.uint64), *kept])
    order = np.argsort(minima, kind="stable")
    seen = np.zeros(1 << FILTER_BITS, bool)
    seen[(minima >> np.uint64(64 - FILTER_BITS)).astype(np.int64)] = True
    few = {}
    for width in range(1, WIDTH):
        items = [k for k, (n, _) in enumerate(runs) if n == width]
        if items:
            keys = np.concatenate([runs[k][1] for k in items])
            by_key = np.argsort(keys, kind="stable")
            few[width] = keys[by_key], np.array(items)[by_key]
    return Index(ids, sets, minima[order], owner[order], seen, threshold, few)


def find(texts: list[str], index: Index) -> list[tuple[int, int, int]]:
    """(text number, item number, shared shingles) of every item found."""
    h, offsets = tv.words(texts)
    return sorted(_long(h, offsets, index) + _short(h, offsets, index))


def _short(h: np.ndarray, offsets: np.ndarray, index: Index) -> list[tuple[int, int, int]]:
    """Items of fewer than five words: all their words in a row, anywhere in a text."""
    found: set[tuple[int, int, int]] = set()
    for width, (keys, owner) in index.short.items():
        rolled = tv.roll(h, width)
        lo, hi = np.searchsorted(keys, rolled), np.searchsorted(keys, rolled, "right")
        at = np.flatnonzero(hi > lo)
        doc = np.searchsorted(offsets, at, "right") - 1
        inside = at + width <= offsets[doc + 1]
        at, doc = at[inside], doc[inside]
        for d, run in np.unique(np.stack([doc, lo[at]], 1), axis=0).tolist():
            found |= {(d, int(i), 1) for i in owner[run : np.searchsorted(keys, keys[run], "right")]}
    return list(found)


def _long(h: np.ndarray, offsets: np.ndarray, index: Index) -> list[tuple[int, int, int]]:
    if len(h) < WIDTH or not len(index.minima):
        return []
    rolled = tv.roll(h, WIDTH)
    at = np.flatnonzero(index.seen[(rolled >> np.uint64(64 - FILTER_BITS)).astype(np.int64)])
    lo, hi = np.searchsorted(index.minima, rolled[at]), np.searchsorted(index.minima, rolled[at], "right")
    doc = np.searchsorted(offsets, at, "right") - 1
    real = (hi > lo) & (at + WIDTH <= offsets[doc + 1])
    pairs = {(int(d), int(i)) for d, a, b in zip(doc[real], lo[real], hi[real], strict=True) for i in index.owner[a:b]}
    out, last, own = [], -1, None
    for d, i in sorted(pairs):
        if d != last:
            own, last = np.unique(rolled[offsets[d] : offsets[d + 1] - WIDTH + 1]), d
        s = index.sets[i]
        where = np.searchsorted(own, s)
        shared = int((own[np.minimum(where, len(own) - 1)] == s).sum())
        if shared >= index.threshold * len(s) - 1e-9:
            out.append((d, i, shared))
    return out


def _block_count(items: DataFrame, block_bytes: int) -> int:
    return -(-(items.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // block_bytes) or 1


def _blocks(items: DataFrame, n: int):
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(n))
    for i in range(n):
        rows = (items if n == 1 else items.where(part == i)).where(F.col("text").isNotNull()).select("item_id", "text").collect()
        yield [(r[0], r[1]) for r in sorted(rows, key=lambda r: (r[0] is None, r[0], r[1]))]


def hits(docs: DataFrame, items: DataFrame, threshold: float = 0.8, block_bytes: int = 32 << 20, short: bool = False) -> DataFrame:
    """doc_id, item_id, n_shared, n_item, containment: a row for each item in each document."""
    doc_kind, item_kind = docs.schema["doc_id"].dataType.simpleString(), items.schema["item_id"].dataType.simpleString()
    parts, n = [], _block_count(items, block_bytes)
    for rows in _blocks(items, n):
        held = docs.sparkSession.sparkContext.broadcast(build(rows, threshold, short))

        def run(batches, held=held):
            index = held.value
            for batch in batches:
                texts, ids = tv.text_column(batch, "text"), batch.column(0).to_pylist()
                found = [(a + d, i, s) for a, b in tv.spans_by_size([len(t) for t in texts]) for d, i, s in find(texts[a:b], index)]
                if found:
                    size = [len(index.sets[i]) for _, i, _ in found]
                    columns = [[ids[d] for d, _, _ in found], [index.item_ids[i] for _, i, _ in found], [s for *_, s in found], size, [s / n for (*_, s), n in zip(found, size, strict=True)]]
                    kinds = [batch.schema[0].type, None, pa.int32(), pa.int32(), pa.float64()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], ["doc_id", "item_id", "n_shared", "n_item", "containment"])

        found = docs.select("doc_id", "text").mapInArrow(run, f"doc_id {doc_kind}, item_id {item_kind}, n_shared int, n_item int, containment double")
        if n > 1:
            found = saved(found, "hits")
            held.destroy()
        parts.append(found)
    return reduce(DataFrame.unionByName, parts)


def keep_clean(docs: DataFrame, items: DataFrame, threshold: float = 0.8, block_bytes: int = 32 << 20, short: bool = False) -> DataFrame:
    """Rows in which no item is found; all columns."""
    n, left = _block_count(items, block_bytes), None
    for rows in _blocks(items, n):
        held = docs.sparkSession.sparkContext.broadcast(build(rows, threshold, short))

        def run(batches, held=held):
            for batch in batches:
                texts = tv.text_column(batch, "text")
                clean = np.ones(len(texts), bool)
                for a, b in tv.spans_by_size([len(t) for t in texts]):
                    clean[[a + d for d, *_ in find(texts[a:b], held.value)]] = False
                yield batch.filter(pa.array(clean))

        docs = docs.mapInArrow(run, docs.schema)
        if n > 1:
            docs = saved(docs, "clean")
            held.destroy()
            if left is not None:
                dropped(left)
            left = docs
    return docs
