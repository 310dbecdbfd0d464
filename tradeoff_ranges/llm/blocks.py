"""Hot keys: joins to a table of keys, and comparing all members of a bucket, in bounded tasks.

A bucket of up to ``limit`` rows is one block. A larger one is dealt into c chunks, and
every pair of chunks is a block of its own: each pair of rows meets in exactly one block,
no block holds more than about two chunks, and a bucket of any size is spread over many
tasks. Nothing is cut off.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

HOT_SHARE = 1000


def looked_up(rows: DataFrame, lookup: DataFrame, keys: list[str], hits: str, n: int, how: str = "left") -> DataFrame:
    """``rows`` joined to ``lookup`` (one row a key), however many rows share a key.

    ``hits`` is lookup's count of the rows of a key, ``n`` a number of rows of which all hits
    are a small multiple k. Keys of n / 1000 hits and more, 1000 k at most, are broadcast, so
    their rows stay where they are; the others are shuffled. Rows with a null key have no
    match and aren't moved either. ``how``: left or inner."""
    hot = max(1, n // HOT_SHARE)
    known = reduce(lambda a, b: a & b, (F.col(k).isNotNull() for k in keys))
    heavy, light = F.broadcast(lookup.where(F.col(hits) >= hot)), lookup.where(F.col(hits) < hot)
    sound = rows.where(known)
    parts = [sound.join(heavy, keys), sound.join(heavy.select(keys), keys, "left_anti").join(light, keys, how)]
    out = parts[0].unionByName(parts[1])
    if how == "left":
        out = out.unionByName(rows.where(~known), allowMissingColumns=True)
    return out


def dealt(rows: DataFrame, key: str, row_id: str, limit: int, n: int) -> DataFrame:
    """Adds chunk, and the block (lo, hi) for each copy of the row. Buckets of one row go.
    ``n``: as in ``looked_up``."""
    sizes = rows.groupBy(key).agg(F.count("*").alias("bucket_rows")).where("bucket_rows > 1").withColumn("chunks", F.ceil(F.col("bucket_rows") / limit).cast("int"))
    placed = looked_up(rows, sizes, [key], "bucket_rows", n, "inner").withColumn("chunk", F.pmod(F.xxhash64(F.lit(key), row_id), F.col("chunks")).cast("int"))
    return placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1))).withColumn("lo", F.least("chunk", "other")).withColumn("hi", F.greatest("chunk", "other")).drop("bucket_rows", "chunks", "other")
