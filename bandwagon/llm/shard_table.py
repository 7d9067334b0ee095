"""Placement by a permutation-filled lookup table, in DataFrame functions only.

Each shard has a preference order over the slots of a prime-sized table, given by an offset and a
step.  Shards take turns; on its turn a shard claims the first slot of its order that is still free.
A row's key is hashed to a slot, and a broadcast of the small table gives its shard.

Defined results: a null key counts as empty text; repeated keys go to the same shard; an empty table
gives an empty table; a column of the input named like an output is refused.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: 16 shards over 2039 slots: over 100 slots each, so loads differ by less than one percent.
SHARDS = 16
SLOTS = 2039
#: The table is broadcast; this proves its size (under 1 MB).
MOST_SLOTS = 10_007


def _prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def key_hash(key: Column) -> Column:
    """First 32 bits of MD5; the same number in any SQL engine."""
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit(""))), 1, 8), 16, 10).cast("long")


def lookup_table(spark: SparkSession, shards: list[str], slots: int = SLOTS) -> DataFrame:
    """(slot, shard) for each slot.  One fold over the turns, inside one row: the work is slots^2 steps."""
    if not _prime(slots) or slots > MOST_SLOTS or not 0 < len(shards) < slots:
        raise ValueError(f"slots must be a prime up to {MOST_SLOTS} and over the number of shards")
    n = len(shards)
    names = F.array(*map(F.lit, shards))
    order = spark.range(1).select(
        names.alias("names"),
        F.transform(names, lambda s: (key_hash(F.concat(s, F.lit("/offset"))) % slots).cast("int")).alias("offsets"),
        F.transform(names, lambda s: (key_hash(F.concat(s, F.lit("/step"))) % (slots - 1) + 1).cast("int")).alias("steps"),
    )

    def turn(table: Column, t: Column) -> Column:
        who = t % n
        start, step = F.element_at("offsets", who + 1), F.element_at("steps", who + 1)
        wishes = F.transform(F.sequence(F.lit(0), F.lit(slots - 1)), lambda j: (start + j * step) % slots)
        free = F.element_at(F.filter(wishes, lambda s: F.element_at(table, s + 1) < 0), 1)
        return F.element_at(F.transform(F.array(free), lambda got: F.transform(table, lambda x, s: F.when(s == got, who).otherwise(x))), 1)

    filled = F.aggregate(F.sequence(F.lit(0), F.lit(slots - 1)), F.array_repeat(F.lit(-1), slots), turn)
    return order.select("names", F.posexplode(filled).alias("slot", "who")).select("slot", F.element_at("names", F.col("who") + 1).alias("shard"))


def place(rows: DataFrame, key: str, table: DataFrame, slots: int = SLOTS) -> DataFrame:
    """rows with slot and shard; the broadcast side has exactly ``slots`` rows."""
    if clash := {"slot", "shard"} & {c.lower() for c in rows.columns}:
        raise ValueError(f"columns {sorted(clash)} are in the input already")
    return rows.withColumn("slot", (key_hash(F.col(key)) % slots).cast("int")).join(F.broadcast(table), "slot")


def moved_share(before: DataFrame, after: DataFrame) -> DataFrame:
    """Share of slots that change their shard between two tables of one size."""
    return before.alias("b").join(after.alias("a"), "slot").agg(F.avg((F.col("b.shard") != F.col("a.shard")).cast("double")).alias("moved_share"))


def shard_names(n: int = SHARDS) -> list[str]:
    return [f"shard-{i:02d}" for i in range(n)]
