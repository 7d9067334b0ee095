"""Joins that Spark has no single operator for: as-of, bucketed range, skew-salted equi-join."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, values: list[str]) -> DataFrame:
    """left with the values of the right row of the same key that is latest at or before left_time (null without one).

    One union and one window by key: each side is shuffled once and sorted once, nothing is paired.  ``right`` has
    at most one row for a key and time.
    """
    cols = left.columns
    l = left.select(F.col(key).alias("__k"), F.col(left_time).alias("__t"), F.lit(1).alias("__side"), F.struct(*cols).alias("__row"), *(F.lit(None).cast(right.schema[v].dataType).alias(f"__{v}") for v in values), F.lit(None).cast("boolean").alias("__there"))
    none = F.lit(None).cast(l.schema["__row"].dataType)
    r = right.select(F.col(key).alias("__k"), F.col(right_time).alias("__t"), F.lit(0).alias("__side"), none.alias("__row"), *(F.col(v).alias(f"__{v}") for v in values), F.lit(True).alias("__there"))
    w = Window.partitionBy("__k").orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, 0)
    packed = F.when(F.col("__there"), F.struct(*(F.col(f"__{v}").alias(v) for v in values)))
    both = l.unionByName(r).withColumn("__last", F.last(packed, ignorenulls=True).over(w)).where("__side = 1")
    return both.select("__row.*", *(F.col(f"__last.{v}").alias(v) for v in values))


#: Largest broadcast of keys, and bytes a key takes in the hash table that the driver builds of them.
BROADCAST_BYTES, KEY_BYTES = 64 << 20, 40


def broadcast_join(big: DataFrame, small: DataFrame, on: Column) -> DataFrame:
    """An equi-join that broadcasts ``small``, a few narrow columns, unless its rows, which are counted, take over BROADCAST_BYTES; then both sides are shuffled."""
    fits = small.count() * KEY_BYTES * len(small.columns) <= BROADCAST_BYTES
    return big.join(small.hint("broadcast" if fits else "shuffle_hash"), on)


def range_join(points: DataFrame, ranges: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Rows with low <= at < high: an equi-join on buckets of ``width``, so no side meets all of the other.

    A range is copied to each bucket that it touches; choose a width near the usual length of a range.
    """
    p = points.withColumn("__b", F.floor(F.col(at) / width))
    r = ranges.withColumn("__b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return p.join(r, "__b").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("__b")


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int, spread: Column) -> DataFrame:
    """An equi-join where one key may hold a large part of ``big``: its rows are dealt by ``spread``, the other side is copied ``salts`` times."""
    b = big.withColumn("__s", F.pmod(F.xxhash64(spread), F.lit(salts)).cast("int"))
    s = small.withColumn("__s", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return b.join(s, [key, "__s"]).drop("__s")


def interval_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, interval: str) -> DataFrame:
    """Rows of one key with right_time in [left_time, left_time + interval]."""
    return left.join(right, key).where((F.col(right_time) >= F.col(left_time)) & (F.col(right_time) <= F.col(left_time) + F.expr(f"INTERVAL {interval}")))
