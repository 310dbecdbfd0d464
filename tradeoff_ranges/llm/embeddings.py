"""Near-duplicate vectors by Euclidean p-stable hashing and exact cosine checks.

Vectors are brought to length 1, where a cosine of 0.98 is a distance of 0.2. Each of
``tables`` hash tables joins ``width`` quantised Gaussian projections; a pair at exactly
that distance shares none of the 28 tables with probability 1e-4, nearer pairs far less.
Rows meet in buckets of (label, table, cells). A pair is judged, by its cosine in double
precision, only in the first table where it meets, so links are counted once and never
listed: a block returns each vector's count and its place in the block's own components.
Equal vectors are one node with a count from the start; large buckets are spread over
many blocks, none is cut.

Defined results: a null label, a null or empty vector, null, infinite or NaN components
and zero length link with nothing; vectors of different lengths never link; repeated
vec_ids are separate rows with one number; an empty table gives an empty one; further
columns are not read.
"""

from __future__ import annotations

from functools import lru_cache, partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import dealt, looked_up
from .components import components
from .scratch import dropped, saved

TABLES, WIDTH, CELL = 28, 12, 1.6
SEED = 20_011
BLOCK = ["bucket", "lo", "hi", "label", "dim", "table"]
SMALL = 48  # rows up to which blocks are judged together


@lru_cache(64)
def _projections(dim: int, tables: int, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    rng = np.random.default_rng([SEED, dim])
    return rng.standard_normal((dim, tables * width)), rng.random(tables * width) * CELL, rng.integers(1, 1 << 62, tables * width, np.int64) | 1


def table_keys(unit: np.ndarray, tables: int, width: int) -> np.ndarray:
    """rows x tables, 32-bit hashes of the cells."""
    lines, shift, odd = _projections(unit.shape[1], tables, width)
    cells = np.floor((unit @ lines + shift) / CELL).astype(np.int64)
    h = (cells * odd).reshape(len(unit), tables, width).sum(2).astype(np.uint64)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return (h >> np.uint64(32)).astype(np.uint32)


def _hash(batches, tables: int, width: int):
    for batch in batches:
        nodes, vectors = batch.column(0), batch.column(1)
        flat, ends = vectors.flatten().to_numpy(), np.concatenate([[0], np.cumsum(vectors.value_lengths().to_numpy())])
        keys, sizes = np.zeros((len(nodes), tables), np.uint32), np.diff(ends)
        for dim in np.unique(sizes):
            at = np.flatnonzero(sizes == dim)
            x = flat[ends[at][:, None] + np.arange(dim)].astype(np.float64)
            x /= np.abs(x).max(1, keepdims=True)
            keys[at] = table_keys(x / np.linalg.norm(x, axis=1, keepdims=True), tables, width)
        offsets = pa.array(np.arange(0, len(nodes) * tables + 1, tables, dtype=np.int32))
        yield pa.RecordBatch.from_arrays([nodes, pa.ListArray.from_arrays(offsets, pa.array(keys.ravel().view(np.int32)))], ["node", "keys"])


def _unit(flat: np.ndarray, rows: int) -> np.ndarray:
    x = flat.astype(np.float64).reshape(rows, -1)
    x /= np.abs(x).max(1, keepdims=True)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    return x


class _Forest:
    """Counts of links and joined roots over the rows of one batch."""

    def __init__(self, copies: np.ndarray):
        self.copies, self.links, self.root = copies, np.zeros(len(copies), np.int64), np.arange(len(copies))

    def add(self, a: np.ndarray, b: np.ndarray) -> None:
        root = self.root
        np.add.at(self.links, a, self.copies[b])
        np.add.at(self.links, b, self.copies[a])
        while True:
            ra, rb = root[a], root[b]
            apart = ra != rb
            if not apart.any():
                break
            np.minimum.at(root, np.maximum(ra, rb)[apart], np.minimum(ra, rb)[apart])
            while (root[root] != root).any():
                root = self.root = root[root]


def _judge_large(x: np.ndarray, keys: np.ndarray, chunk: np.ndarray, lo: int, hi: int, least: float, at: int, forest: _Forest) -> None:
    """One block by matrix products. ``keys``: of the tables before this one."""
    first, second = np.flatnonzero(chunk == lo), np.flatnonzero(chunk == hi)
    for i in range(0, len(first), 256):
        p = first[i : i + 256]
        u, v = np.nonzero(x[p] @ x[second].T >= least)
        u, v = p[u], second[v]
        if lo == hi:
            u, v = u[u < v], v[u < v]
        for k in range(0, len(u), 200_000):
            a, b = u[k : k + 200_000], v[k : k + 200_000]
            new = ~(keys[a] == keys[b]).any(1)
            forest.add(at + a[new], at + b[new])


def _judge_small(x: np.ndarray, keys: np.ndarray, table: np.ndarray, group: np.ndarray, least: float, at: np.ndarray, forest: _Forest) -> None:
    """All blocks of few rows at once: rows side by side, two apart, and so on."""
    step, before = 1, np.arange(keys.shape[1])
    while step < len(group):
        a = np.flatnonzero(group[step:] == group[:-step])
        if not len(a):
            break
        b = a + step
        near = np.einsum("ij,ij->i", x[a], x[b]) >= least
        a, b = a[near], b[near]
        new = ~((keys[a] == keys[b]) & (before < table[a][:, None])).any(1)
        forest.add(at[a[new]], at[b[new]])
        step += 1


def _judge(rows: pa.Table, starts: np.ndarray, least: float) -> pa.RecordBatch:
    """Links of whole blocks: for rows that have any, node, n_links and a root of their class."""
    node, copies, chunk, lo, hi, table = (rows.column(k).to_numpy() for k in ("node", "copies", "chunk", "lo", "hi", "table"))
    keys = rows.column("keys").combine_chunks().flatten().to_numpy().reshape(len(node), -1)
    vectors = rows.column("embedding").combine_chunks()
    dims, flat = vectors.value_lengths().to_numpy(), vectors.flatten().to_numpy()
    ends = np.concatenate([[0], np.cumsum(dims)])
    forest, sizes = _Forest(copies), np.diff(np.append(starts, len(node)))
    group = np.repeat(np.arange(len(starts)), sizes)
    for k in np.flatnonzero((sizes > SMALL) | (lo[starts] != hi[starts])):
        s, e = starts[k], starts[k] + sizes[k]
        _judge_large(_unit(flat[ends[s] : ends[e]], e - s), keys[s:e, : table[s]], chunk[s:e], lo[s], hi[s], least, s, forest)
    small = (sizes <= SMALL) & (lo[starts] == hi[starts])
    for dim in np.unique(dims[starts][small]):
        at = np.flatnonzero((small & (dims[starts] == dim))[group])
        _judge_small(_unit(flat[ends[at][:, None] + np.arange(dim)], len(at)), keys[at], table[at], group[at], least, at, forest)
    some = forest.links > 0
    return pa.RecordBatch.from_arrays([pa.array(node[some]), pa.array(forest.links[some]), pa.array(node[forest.root[some]])], ["node", "n_links", "root"])


def _judge_stream(batches, least: float):
    """Rows come sorted by block; a block that a batch cuts waits for its rest."""
    rest = None
    for batch in batches:
        rows = pa.Table.from_batches([batch]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([batch])])
        if not rows.num_rows:
            continue
        new = np.zeros(rows.num_rows, bool)
        new[0] = True
        for k in BLOCK:  # the hash of a bucket is not trusted: label, length and table must agree as well
            v = rows.column(k).combine_chunks()
            v = (v if pa.types.is_integer(v.type) else v.dictionary_encode().indices).to_numpy()
            new[1:] |= v[1:] != v[:-1]
        starts = np.flatnonzero(new)
        if len(starts) > 1:
            yield _judge(rows.slice(0, starts[-1]), starts[:-1], least)
        rest = rows.slice(starts[-1])
    if rest is not None and rest.num_rows:
        yield _judge(rest, np.zeros(1, np.int64), least)


def links(vectors: DataFrame, least: float = 0.98, tables: int = TABLES, width: int = WIDTH, limit: int = 2048) -> DataFrame:
    """vec_id, n_links, component_id, kept."""
    sound = F.col("label").isNotNull() & (F.size("embedding") > 0) & F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("embedding", lambda x: x != 0)
    rows = vectors.select("vec_id", "label", "embedding", *(F.when(sound, F.xxhash64(F.lit(k), "embedding")).alias(f"h{k}") for k in (1, 2)))
    equal = rows.where("h1 is not null").groupBy("label", "h1", "h2").agg(F.min("vec_id").alias("first_id"), F.count("*").alias("copies"), F.first("embedding").alias("embedding"))
    nodes = saved(equal.withColumn("node", F.monotonically_increasing_id()), "vectors")
    n = nodes.count()
    hashed = nodes.select("node", "embedding").mapInArrow(partial(_hash, tables=tables, width=width), "node long, keys array<int>")
    hashed = saved(hashed, "hashed")
    of = nodes.select("node", "label", F.size("embedding").alias("dim"), "copies", "embedding").join(hashed, "node")
    members = nodes.select("node", "label", F.size("embedding").alias("dim")).join(hashed, "node").select("node", "label", "dim", F.posexplode("keys").alias("table", "cell"))
    members = members.select("node", "table", F.xxhash64("label", "dim", "table", "cell").alias("bucket"))
    # full rows join only where a bucket has company
    placed = dealt(members, "bucket", "node", limit, n).join(of, "node")

    blocks = placed.repartition("bucket", "lo", "hi").sortWithinPartitions(*BLOCK)
    found = saved(blocks.mapInArrow(partial(_judge_stream, least=least), "node long, n_links long, root long"), "links")
    n_links = found.groupBy("node").agg(F.sum("n_links").alias("others"))
    groups = components(found.select(F.col("node").alias("a"), F.col("root").alias("b")))
    known = saved(nodes.select("node", "label", "h1", "h2", "first_id", "copies").join(n_links, "node", "left").join(groups, "node", "left").withColumn("component", F.coalesce("component", "node")), "classes_of_vectors")
    dropped(hashed, found, nodes)
    heads = known.groupBy("component").agg(F.min("first_id").alias("component_id"), F.count("*").alias("hits"))
    known = looked_up(known, heads, ["component"], "hits", n, "inner").select("label", "h1", "h2", "copies", (F.col("copies") - 1 + F.coalesce("others", F.lit(0))).alias("n_links"), "component_id")
    out = looked_up(rows.select("vec_id", "label", "h1", "h2"), known, ["label", "h1", "h2"], "copies", n)
    component = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("vec_id"), F.lit(True)).alias("kept"))
