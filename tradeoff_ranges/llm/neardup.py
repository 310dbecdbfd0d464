"""Near-duplicate documents by DartMinHash signatures of five-word shingle sets.

Every element of a weighted set owns a strip of the plane as wide as its weight. Hashed
darts land in the strips as a Poisson process that depends on the element alone: their
gaps along the rank axis are exponential, their place across the strip is uniform. Darts
below the reach ``t (ln t + 2) / total weight`` are thrown, each falls to one of t
coordinates, and a coordinate keeps its earliest dart; a set with an empty coordinate
throws again with twice the reach. So a signature costs about t ln t darts however large
the set is, and two signatures agree at a coordinate with probability equal to the
weighted Jaccard similarity. ``signatures`` takes any weights; the similarity of the
queries is that of plain sets, so there every distinct shingle weighs 1.

Banding (24 bands of 4: a pair at 0.8 is missed with probability 3e-6) yields buckets.
First every text is compared exactly with the smallest text of each of its buckets. Then,
in buckets that still span several classes, all pairs of different classes whose whole
signatures agree well enough are compared exactly as well, large buckets in many tasks;
a block returns only the links that join classes, fewer than it has rows.
Classes are the connected components. Exact copies share one node from the start.

Defined results: null and empty texts are each a class of their own; texts without a word
match equal texts only; texts of fewer than five words count as one shingle of all their
words; repeated rows are copies, of which one is kept; the class id is the smallest
doc_id (nulls last); an empty table gives an empty one; further columns pass through.
"""

from __future__ import annotations

from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .blocks import dealt, looked_up
from .components import components
from .scratch import dropped, saved, unused

WIDTH, BANDS, ROWS = 5, 24, 4
_STEP, _STRIP = np.uint64(0xD6E8FEB86659FD93), np.uint64(0xA0761D6478BD642F)


def _throw(elements: np.ndarray, weights: np.ndarray, owner: np.ndarray, reach: np.ndarray, t: int) -> np.ndarray:
    """Sorted darts of all sets: (set * t + coordinate) above, the bits of the rank below."""
    found = [np.zeros(0, np.uint64)]
    for strip in range(max(0, int(np.ceil(np.log2(weights.max())))) + 1 if len(weights) else 0):
        low, width = (0.0, 1.0) if strip == 0 else (2.0 ** (strip - 1), 2.0 ** (strip - 1))
        at = np.flatnonzero(weights > low)
        seed = elements[at] + np.uint64(strip * int(_STRIP) % 2**64)
        rank = np.zeros(len(at))
        while len(at):
            seed = seed + _STEP
            x = tv.mix(seed)
            rank = rank - np.log(((x >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53) / width
            below = rank < reach[owner[at]]
            at, seed, rank, x = at[below], seed[below], rank[below], x[below]
            y = tv.mix(x + _STRIP)
            inside = low + width * ((y >> np.uint64(32)).astype(np.float64) * 2.0**-32) < weights[at]
            key = owner[at].astype(np.uint64) * np.uint64(t) + ((y & np.uint64(0xFFFFFFFF)) * np.uint64(t) >> np.uint64(32))
            found.append(((key << np.uint64(32)) | rank.astype(np.float32).view(np.uint32).astype(np.uint64))[inside])
    return np.sort(np.concatenate(found))


def signatures(sets: list[np.ndarray], t: int, weights: list[np.ndarray] | None = None) -> np.ndarray:
    """t coordinates (uint32) for every set of 64-bit elements; zeros for an empty set."""
    out = np.zeros((len(sets), t), np.uint32)
    mass = np.array([float(len(s)) if weights is None else float(weights[i].sum()) for i, s in enumerate(sets)])
    todo, reach = np.flatnonzero(mass > 0), np.zeros(len(sets))
    reach[todo] = t * (np.log(t) + 2) / mass[todo]
    while len(todo):
        elements = np.concatenate([sets[i] for i in todo])
        w = np.ones(len(elements)) if weights is None else np.concatenate([weights[i] for i in todo]).astype(np.float64)
        darts = _throw(elements, w, np.repeat(np.arange(len(todo)), [len(sets[i]) for i in todo]), reach[todo], t)
        key = darts >> np.uint64(32)
        first = np.ones(len(key), bool)
        np.not_equal(key[1:], key[:-1], out=first[1:])
        filled = np.zeros(len(todo) * t, np.uint32)
        filled[key[first].astype(np.int64)] = (darts[first] & np.uint64(0xFFFFFFFF)).astype(np.uint32)
        filled = filled.reshape(-1, t)
        whole = (filled > 0).all(1)
        out[todo[whole]] = filled[whole]
        todo = todo[~whole]
        reach[todo] *= 2
    return out


def band_hashes(signature: np.ndarray, bands: int, rows: int) -> np.ndarray:
    h = np.arange(bands, dtype=np.uint64)[None, :] * _STRIP + np.uint64(1)
    parts = signature.reshape(len(signature), bands, rows).astype(np.uint64)
    for k in range(rows):
        h = tv.mix(h * _STEP + parts[:, :, k])
    return h.view(np.int64)


def _sign(batches, bands: int, rows: int):
    for batch in batches:
        texts = tv.text_column(batch, "text")
        for a, b in tv.spans_by_size([len(t) for t in texts], 2 * tv.BATCH_CHARS):
            sets = tv.shingles(texts[a:b], WIDTH)
            signature = signatures(sets, bands * rows)
            short = [np.unique((s >> np.uint64(32)).astype(np.uint32)).view(np.int32) for s in sets]
            none = np.array([not len(s) for s in sets])
            offsets = np.concatenate([[0], np.cumsum([len(s) for s in short])]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([np.zeros(0, np.int32), *short])))
            ends = np.arange(0, len(sets) * bands + 1, bands, dtype=np.int32)
            keys = pa.ListArray.from_arrays(pa.array(ends), pa.array(band_hashes(signature, bands, rows).ravel()), mask=pa.array(none))
            light = pa.array([x.tobytes() for x in signature.astype(np.uint8)], pa.binary())
            rest = batch.slice(a, b - a)
            yield pa.RecordBatch.from_arrays([*(rest.column(k) for k in ("doc_id", "c1", "c2", "uid")), keys, light, lists], ["doc_id", "c1", "c2", "uid", "bands", "light", "sh"])


def _content(docs: DataFrame) -> list:
    """Two independent 64-bit hashes of the text; null for null and empty texts."""
    some = F.length("text") > 0
    return [F.when(some, F.xxhash64(F.lit(k), "text")).alias(f"c{k}") for k in (1, 2)]


def _verified(pairs: DataFrame, sets: DataFrame, threshold: float) -> DataFrame:
    """The pairs (a, b) of nodes whose shingle sets have a Jaccard similarity of ``threshold``."""
    left, right = sets.select(F.col("node").alias("a"), F.col("sh").alias("x")), sets.select(F.col("node").alias("b"), F.col("sh").alias("y"))
    size = F.size("x") + F.size("y")
    fits = F.least(F.size("x"), F.size("y")) >= threshold * F.greatest(F.size("x"), F.size("y"))
    both = pairs.join(left, "a").join(right, "b").where(fits).withColumn("shared", F.size(F.array_intersect("x", "y")))
    return saved(both.where(F.col("shared") >= threshold * (size - F.col("shared")) - 1e-9).select("a", "b"), "verified")


def _across(block: pa.Table, threshold: float, least: int) -> pa.Table:
    """Links of one block between different classes, as each node's root in the block.

    A pair is judged in the first band it shares only: signatures that agree at fewer than
    ``least`` coordinates are passed over, the others are compared shingle by shingle,
    likely ones first; pairs that earlier links have joined need no more proof."""
    c = {k: block.column(k).to_numpy() for k in ("node", "component", "chunk")}
    band, lo, hi = (block.column(k)[0].as_py() for k in ("band", "lo", "hi"))
    sig = np.frombuffer(b"".join(block.column("light").to_pylist()), np.uint8).reshape(len(c["node"]), -1)
    keys = block.column("bands").combine_chunks().flatten().to_numpy().reshape(len(sig), -1)
    earlier = keys[:, : int(np.flatnonzero((keys == band).any(0))[0])]
    lists = block.column("sh").combine_chunks()
    sizes = lists.value_lengths().to_numpy()
    flat, at = lists.flatten().to_numpy().view(np.uint32), np.concatenate([[0], np.cumsum(sizes)])
    first, second = np.flatnonzero(c["chunk"] == lo), np.flatnonzero(c["chunk"] == hi)
    root = np.unique(c["component"], return_inverse=True)[1]  # classes first, then what links join
    ends: list[tuple[int, int]] = []
    for i in first.tolist():
        q = second[second > i] if lo == hi else second
        q = q[(root[q] != root[i]) & (np.minimum(sizes[q], sizes[i]) >= threshold * np.maximum(sizes[q], sizes[i]))]
        agree = (sig[q] == sig[i]).sum(1)
        q, agree = q[agree >= least], agree[agree >= least]
        q = q[np.argsort(-agree, kind="stable")]
        q = q[~(earlier[q] == earlier[i]).any(1)]
        own = flat[at[i] : at[i + 1]]
        while len(q):
            part, q = q[:64], q[64:]
            ends_at = np.cumsum(sizes[part])
            values = flat[np.repeat(at[part] - (ends_at - sizes[part]), sizes[part]) + np.arange(ends_at[-1])]
            found = own[np.minimum(np.searchsorted(own, values), len(own) - 1)] == values
            shared = np.add.reduceat(found, ends_at - sizes[part], dtype=np.int64)
            for j in part[shared >= threshold * (sizes[part] + sizes[i] - shared) - 1e-9].tolist():
                if root[i] != root[j]:
                    root[root == root[j]] = root[i]
                    ends.append((i, j))
            q = q[root[q] != root[i]]
    pairs = np.array(ends, np.int64).reshape(-1, 2)
    return pa.table({"a": c["node"][pairs[:, 0]], "b": c["node"][pairs[:, 1]]})


def screen(t: int, threshold: float) -> int:
    """Coordinates of t at which two signatures must agree to be compared exactly: five
    standard deviations below what a pair at ``threshold`` expects."""
    return max(0, int(np.floor(t * (threshold - 5 * np.sqrt(threshold * (1 - threshold) / t)))))


def classes(docs: DataFrame, threshold: float = 0.8, bands: int = BANDS, rows: int = ROWS, limit: int = 512) -> DataFrame:
    """doc_id, class_id, kept, c1, c2: one row for every row of ``docs``."""
    t = bands * rows
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, c1 long, c2 long, uid long, bands array<long>, light binary, sh array<int>"
    base = saved(docs.select("doc_id", "text", *_content(docs), F.monotonically_increasing_id().alias("uid")).mapInArrow(partial(_sign, bands=bands, rows=rows), schema), "signatures")
    n = base.count()
    # a text is a node, named by one of its rows
    nodes = saved(base.where("c1 is not null").groupBy("c1", "c2").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "uid")).alias("first"), F.min("uid").alias("node"), F.count("*").alias("copies")), "texts")
    one = base.join(nodes.select(F.col("node").alias("uid")), "uid", "left_semi").withColumnRenamed("uid", "node")

    members = saved(one.where("bands is not null").select(F.explode("bands").alias("band"), "node"), "members")
    hubs = members.groupBy("band").agg(F.min("node").alias("hub"), F.max("node").alias("last"), F.count("*").alias("hits")).where("hub != last").select("band", "hub", "hits")
    multi = saved(looked_up(members, hubs, ["band"], "hits", n, "inner").select("band", "node", "hub").distinct(), "buckets")
    dropped(members)
    # only texts that share a bucket are looked at further
    full = saved(one.join(multi.select("node").distinct(), "node", "left_semi").select("node", "bands", "light", "sh"), "candidates")
    pairs = multi.where("node != hub").select(F.col("hub").alias("a"), F.col("node").alias("b")).distinct()
    links = _verified(pairs, full.select("node", "sh"), threshold)
    found = components(links)

    # Buckets whose members still lie in several classes: all pairs across classes.
    placed = multi.select("band", "node").join(found, "node", "left").withColumn("component", F.coalesce("component", "node"))
    open_bands = placed.groupBy("band").agg(F.min("component").alias("x"), F.max("component").alias("y"), F.count("*").alias("hits")).where("x != y and hits > 2").select("band", "hits")
    rest = dealt(looked_up(placed, open_bands, ["band"], "hits", n, "inner").drop("hits"), "band", "node", limit, n).join(full, "node")
    least = screen(t, threshold)

    def across(block: pa.Table) -> pa.Table:
        return _across(block, threshold, least)

    more = saved(rest.groupBy("band", "lo", "hi").applyInArrow(across, "a long, b long"), "links_across")
    if not more.isEmpty():
        found = components(links.unionByName(more))

    first = saved(nodes.join(found, "node", "left").withColumn("component", F.coalesce("component", "node")), "classes_of_texts")
    heads = first.groupBy("component").agg(F.min("first").alias("head"), F.count("*").alias("hits"))
    heads = looked_up(first.select("c1", "c2", "copies", "component"), heads, ["component"], "hits", n, "inner").select("c1", "c2", "copies", "head")
    out = looked_up(base.select("doc_id", "uid", "c1", "c2"), heads, ["c1", "c2"], "copies", n)
    out = saved(out.select("doc_id", F.when(F.col("head").isNull(), F.col("doc_id")).otherwise(F.col("head.doc_id")).alias("class_id"), F.coalesce(F.col("uid") == F.col("head.uid"), F.lit(True)).alias("kept"), "c1", "c2"), "classes")
    dropped(base, nodes, multi, full, links, more, first)
    return out


def keep_first(docs: DataFrame, threshold: float = 0.8) -> DataFrame:
    """One row of each class, with all its columns."""
    names = {c: unused(docs, f"near_dup_{c}") for c in ("c1", "c2", "id", "copies", "own1", "own2")}
    rows = classes(docs, threshold)
    keys = rows.where("c1 is not null").groupBy("doc_id", "c1", "c2").agg(F.max("kept").alias("kept"), F.count("*").alias("copies")).where("kept")
    keys = keys.select(F.col("doc_id").alias(names["id"]), *(F.col(c).alias(names[c]) for c in ("c1", "c2", "copies")))
    c1, c2 = _content(docs)
    hashed = docs.select("*", c1.alias(names["own1"]), c2.alias(names["own2"]))
    bare = hashed.where(F.col(names["own1"]).isNull()).select(docs.columns)
    kept = hashed.join(keys, (F.col(names["own1"]) == F.col(names["c1"])) & (F.col(names["own2"]) == F.col(names["c2"])) & F.col("doc_id").eqNullSafe(F.col(names["id"])))
    single = kept.where(F.col(names["copies"]) == 1).select(docs.columns)
    repeated = kept.where(F.col(names["copies"]) > 1).dropDuplicates([names["c1"], names["c2"], names["id"]]).select(docs.columns)
    return single.unionByName(repeated).unionByName(bare)
