"""Grids from the given tables: price against duration (G1), price against distance (G2),
and independent, correlated and anti-correlated families with sequence laws (G3)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ORIGIN = "1995-01-01"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _sold(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))


def price_duration(spark: SparkSession, sf_dir: str, unit: str = "month") -> DataFrame:
    """ds 'all', t the order's month, week or day, x days to shipping, y price in cents."""
    lag = F.datediff(F.to_date("l_shipdate"), F.to_date("o_orderdate"))
    rows = _sold(spark, sf_dir).select(F.lit("all").alias("ds"), F.date_trunc(unit, "o_orderdate").alias("t"), lag.cast("long").alias("x"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("y"))
    return rows.where("x >= 0").distinct()


def regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """n_nationkey, r_name: 25 rows, for broadcasting."""
    return table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")


def price_duration_by_pair(spark: SparkSession, sf_dir: str, unit: str = "month") -> DataFrame:
    """The same with a ds for every pair of customer and supplier region."""
    there = regions(spark, sf_dir)
    buyer = table(spark, sf_dir, "customer").join(F.broadcast(there), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", F.col("r_name").alias("buyer"))
    seller = table(spark, sf_dir, "supplier").join(F.broadcast(there), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("r_name").alias("seller"))
    rows = _sold(spark, sf_dir).join(buyer, F.col("o_custkey") == F.col("c_custkey")).join(seller, F.col("l_suppkey") == F.col("s_suppkey"))
    lag = F.datediff(F.to_date("l_shipdate"), F.to_date("o_orderdate")).cast("long")
    return rows.select(F.concat_ws(">", "buyer", "seller").alias("ds"), F.date_trunc(unit, "o_orderdate").alias("t"), lag.alias("x"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("y")).where("x >= 0").distinct()


def price_distance(spark: SparkSession, sf_dir: str, unit: str = "day", pooled: bool = True) -> DataFrame:
    """t the event's day or hour, x value in cents, y the k of its properties."""
    ds = F.lit("all") if pooled else F.col("event_type")
    rows = table(spark, sf_dir, "events").select(ds.alias("ds"), F.date_trunc(unit, "ts").alias("t"), F.round(F.col("value") * 100).cast("long").alias("x"), F.get_json_object("props", "$.k").cast("long").alias("y"))
    return rows.where("x is not null and y is not null").distinct()


def _clamp(c: Column) -> Column:
    return F.least(F.greatest(c, F.lit(0)), F.lit(9999)).cast("long")


def uniform_integer(t: Column, k: int, p: int = 2147483647) -> Column:
    """A whole number below p that depends on t and k alone, not linearly."""
    z1 = F.pmod((t + 1) * F.lit(1103515245) + F.lit(12345 * k), F.lit(p))
    z2 = F.pmod(z1 * z1 + F.lit(7919 * k) + t, F.lit(p))
    z3 = F.pmod(z2 * z2 + F.lit(104729), F.lit(p))
    return F.pmod(z3 * F.lit(48271), F.lit(p))


#: Shapes of a sequence of values, as integer functions of a uniform deviate below 1000.
LAWS = ("none", "normal", "zipf", "exponential", "normal_shift", "random_shift")


def sequence_value(law: str, t: Column) -> Column:
    """What the law adds to both axes at t (0 .. about 4000)."""
    u = lambda k: F.floor(uniform_integer(t, k) / F.lit(2147484)).cast("long")  # noqa: E731  0..999
    normal = F.floor((u(1) + u(2) + u(3) + u(4)) / 2).cast("long")
    zipf = F.floor(F.lit(4000) / (u(1) + 1)).cast("long")
    exponential = F.floor(F.lit(4000) * u(1) * u(1) * u(1) / F.lit(1000000000)).cast("long")
    block = F.floor(t / 20).cast("long")
    if law == "none":
        return F.lit(0).cast("long")
    if law == "normal":
        return normal
    if law == "zipf":
        return zipf
    if law == "exponential":
        return exponential
    if law == "normal_shift":
        return normal + F.pmod(block, F.lit(4)) * 1000
    return F.when(F.pmod(uniform_integer(block, 9), F.lit(2)) == 0, normal).otherwise(exponential)


def orders_span(spark: SparkSession, sf_dir: str) -> int:
    """Order numbers run below this."""
    return table(spark, sf_dir, "lineitem").agg(F.max("l_orderkey")).first()[0] + 1


def deviates() -> tuple[Column, Column]:
    """u1 and u2 of G3, in 0..9999, from a line's price and ship date."""
    u1 = _clamp(F.floor((F.col("l_extendedprice") - 900) / 10.41))
    return u1, _clamp(F.expr(f"datediff(to_date(l_shipdate), DATE'{ORIGIN}') * 10000L div 2500"))


def other_axis(kind: str) -> Column:
    """y of the named kind, from u1 and u2; neither shifted nor clamped."""
    side = F.expr("(u2 - 5000) div 5")
    return {"independent": F.col("u2"), "correlated": F.col("u1") + side, "anticorrelated": F.lit(9999) - F.col("u1") + side}[kind]


def shifted(value: Column, shift: Column) -> Column:
    return _clamp(value + shift)


def common_blocks(sizes: list[int], span: int) -> Column:
    """For each order number one, the least, of those that lie in its block at every one of the
    sizes: n even blocks of all numbers below ``span``."""
    number = F.col("l_orderkey").cast("long")
    starts = [F.expr(f"((cast(l_orderkey as bigint) * {n} div {span}) * {span} + {n - 1}) div {n}") for n in sizes]
    return F.when(number < 0, number).otherwise(F.greatest(*starts, F.lit(0).cast("long")))


def family(spark: SparkSession, sf_dir: str, kind: str, width: int | None = None, law: str = "none", blocks: tuple[int, int] | None = None) -> DataFrame:
    """G3: t the month, or the order number div ``width``, or its block among ``blocks[0]``
    even blocks of all numbers below ``blocks[1]``; x, y in 0..9999 of the named kind."""
    u1, u2 = deviates()
    lines = table(spark, sf_dir, "lineitem")
    if width or blocks:
        t = F.expr(f"l_orderkey div {width}" if width else f"cast(l_orderkey as bigint) * {blocks[0]} div {blocks[1]}")
        rows = lines.select(t.cast("long").alias("t"), u1.alias("u1"), u2.alias("u2"))
    else:
        rows = _sold(spark, sf_dir).select((F.year("o_orderdate") * 12 + F.month("o_orderdate") - 1995 * 12 - 1).cast("long").alias("t"), u1.alias("u1"), u2.alias("u2"))
    shift = sequence_value(law, F.col("t"))
    return rows.select(F.lit(kind).alias("ds"), "t", shifted(F.col("u1"), shift).alias("x"), shifted(other_axis(kind), shift).alias("y")).distinct()
