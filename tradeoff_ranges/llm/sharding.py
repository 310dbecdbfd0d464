"""Sharding by a consistent-hash ring with virtual nodes and bounded loads.

A row's place on the ring is a hash of its doc_id and text. The ring is read at a fixed
number of arcs; bytes and rows per arc are one partial aggregate, and that table, whose
size depends on nothing but ``arcs``, is all that the driver sees. There every shard has
``virtual`` points. An arc belongs to the next point clockwise; if that shard's load would
pass (1 + slack) times the mean, the arc goes on clockwise, point by point, to the next
shard with room. Large arcs settle first, so that small ones fill the gaps. Where no shard
has room within the slack, an arc may pass the mean by its own size, and then some shard
always has room: so no load is above the larger of (1 + slack) times the mean and the mean
plus the largest arc. Many points a shard keep the shares near even before any bound is
met, so that few arcs are away from home and few move when a shard is added.

A row's slot is its arc's start in the shard plus its rank inside the arc: windows stay as
fine as the arcs, however large a shard is. Everything on the rows is DataFrame
expressions; text is read once per pass and never shuffled.

The law is ``bytes``: shard sizes are near equal, by the bounded loads.

Defined results: null text counts as none (16 bytes, checksum 0); null doc_ids are hashed
by their text; rows equal in all of doc_id and text share an arc and so a shard, each with
its own slot; an empty table gives an empty one; further columns are not read.
"""

from __future__ import annotations

import math
from bisect import bisect_left
from hashlib import blake2b

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

LAW = "bytes"


def _ring(shards: int, virtual: int) -> tuple[list[int], list[int]]:
    """Places of all points (64 bits), clockwise, and whose they are."""
    points = sorted((int.from_bytes(blake2b(f"{s}/{v}".encode(), digest_size=8).digest(), "big"), s) for s in range(shards) for v in range(virtual))
    return [p for p, _ in points], [s for _, s in points]


def place(loads: dict[int, int], shards: int, arcs: int, virtual: int, slack: float) -> list[int]:
    """The shard of every arc. ``loads``: bytes by arc."""
    points, owners = _ring(shards, virtual)
    home = [bisect_left(points, (arc << 64) // arcs) % len(points) for arc in range(arcs)]
    out, load = [owners[k] for k in home], [0] * shards
    total = sum(loads.values())
    cap = math.floor(total / shards * (1 + slack))
    for arc, size in sorted(loads.items(), key=lambda x: (-x[1], x[0])):
        room = cap if min(load) + size <= cap else total // shards + size
        k = home[arc]
        while load[owners[k]] + size > room:
            k = (k + 1) % len(points)
        out[arc] = owners[k]
        load[owners[k]] += size
    return out


def _table(values: list[int], kind: str):
    """A constant array, folded once by the optimizer."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast(f"array<{kind}>")


def assign(docs: DataFrame, shards: int = 40, arcs: int = 1 << 16, virtual: int = 1024, slack: float = 0.0005) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard."""
    place_hash = F.xxhash64("doc_id", "text")
    rows = docs.select("doc_id", (F.coalesce(F.octet_length("text"), F.lit(0)) + 16).cast("long").alias("size"), F.crc32(F.coalesce("text", F.lit(""))).alias("text_crc32"), place_hash.alias("place"))
    rows = rows.withColumn("arc", F.pmod("place", F.lit(arcs)).cast("int"))
    sums = {r["arc"]: (r["bytes"], r["n"]) for r in rows.groupBy("arc").agg(F.sum("size").alias("bytes"), F.count("*").alias("n")).collect()}
    shard_of = place({a: b for a, (b, _) in sums.items()}, shards, arcs, virtual, slack)
    filled, start = [0] * shards, []
    for arc in range(arcs):
        start.append(filled[shard_of[arc]])
        filled[shard_of[arc]] += sums.get(arc, (0, 0))[1]
    rank = F.row_number().over(Window.partitionBy("arc").orderBy("place", "doc_id", "text_crc32"))
    at = F.col("arc") + 1
    return rows.select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit(LAW).alias("law"),
        F.element_at(_table(shard_of, "int"), at).alias("shard"),
        (F.element_at(_table(start, "bigint"), at) + rank - 1).alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )
