"""Connected components of a table of links, without ever gathering them.

Alternates two contractions until nothing changes: every node points its larger
neighbours to its smallest one, then every node points itself and its smaller neighbours
to the smallest. A node's minimum is a partial aggregate, so a hub of any degree is
summed before the shuffle. Every round is written to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import dropped, saved


def components(links: DataFrame) -> DataFrame:
    """``links``: a, b of one orderable type, not null. Returns node, component (the
    smallest reachable node) of every node that has a link to another."""
    edges = saved(links.where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    mark = None
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("u"), F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, F.col("a") == F.col("u")).select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = large.where("a != b").distinct()
        small = large.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("u"), "m")
        last, edges = edges, saved(large.join(small, F.col("a") == F.col("u")).select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*").where("a != b").distinct(), "links")
        dropped(last)
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == mark:
            break
        mark = now
    return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
