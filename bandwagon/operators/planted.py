"""Items with planted clusters: each cluster has a rule that fixes 40 to 80 % of the attributes.

The value of attribute j of item i in cluster c is fixed by (c, j) where the rule covers j, else drawn by (i, j).
Everything comes from hashes of ids: no driver data, any partition can be made again, and any size by range().
Tokens are longs, ``j * domain + value``, so that a value carries its attribute.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bandwagon.functions.hashing import xx64_int, xx64_long, xx64_text
from bandwagon.operators.cells import lists_of_cells, packed_cells

DOMAIN = 40_000
#: Values that the kernel makes together.
CELLS = 1 << 15


def _draw(*parts: Column) -> Column:
    """A non-negative hash."""
    return F.xxhash64(*parts).bitwiseAND(F.lit((1 << 62) - 1))


def planted(ids: DataFrame, item_id: str, m: int, k: int, domain: int = DOMAIN, low: float = 0.4, high: float = 0.8, seed: int = 1, packed: bool = False) -> DataFrame:
    """item_id, tokens, truth (the planted cluster) for the given ids.

    A vectorised kernel, equal to ``planted_expression``; packed: tokens as bytes (see cells).
    """

    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start = xx64_int(np.array([seed]), np.array([42], np.uint64))
        of_cluster, of_share, of_rule, of_fixed, of_free = (xx64_text(x, start) for x in (b"cluster", b"share", b"rule", b"fixed", b"free"))
        j = np.arange(m)
        step = max(1, CELLS // m)
        for batch in batches:
            i = batch.column(0).to_numpy()
            truth = _rest(xx64_long(i, of_cluster), k).astype(np.int32)
            share = low + (high - low) * _rest(xx64_int(truth, of_share), 1000) / 1000.0
            rule, fixed, free = xx64_int(truth, of_rule), xx64_int(truth, of_fixed), xx64_long(i, of_free)
            tokens = np.empty((len(i), m), np.int64)
            for x in range(0, len(i), step):
                covered, set_, drawn = (_rest(xx64_int(j[None], h[x : x + step, None]), n) for h, n in ((rule, 10_000), (fixed, domain), (free, domain)))
                tokens[x : x + step] = j * domain + np.where(covered < share[x : x + step, None] * 10_000, set_, drawn)
            yield pa.RecordBatch.from_arrays([batch.column(0), (packed_cells if packed else lists_of_cells)(tokens), pa.array(truth).cast(pa.string())], names=["item_id", "tokens", "truth"])

    return ids.select(F.col(item_id).cast("long").alias("item_id")).where("item_id is not null").mapInArrow(make, f"item_id long, tokens {'binary' if packed else 'array<bigint>'}, truth string")


def _rest(hashed: np.ndarray, n: int) -> np.ndarray:
    """What _draw leaves of a hash, modulo n."""
    x = hashed & np.uint64((1 << 62) - 1)
    return (x - x // np.uint64(n) * np.uint64(n)).astype(np.int64)


def planted_expression(ids: DataFrame, item_id: str, m: int, k: int, domain: int = DOMAIN, low: float = 0.4, high: float = 0.8, seed: int = 1) -> DataFrame:
    """planted as a plan, in the JVM."""
    i = F.col(item_id).cast("long")
    s = F.lit(seed)
    cluster = (_draw(s, F.lit("cluster"), i) % k).cast("int")
    with_rule = ids.select(i.alias("item_id"), cluster.alias("truth"))
    share = low + (high - low) * (_draw(s, F.lit("share"), F.col("truth")) % 1000) / 1000.0

    def value(j: Column) -> Column:
        covered = _draw(s, F.lit("rule"), F.col("truth"), j) % 10_000 < share * 10_000
        return F.when(covered, _draw(s, F.lit("fixed"), F.col("truth"), j) % domain).otherwise(_draw(s, F.lit("free"), F.col("item_id"), j) % domain)

    tokens = F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda j: j.cast("long") * domain + value(j))
    return with_rule.select("item_id", tokens.alias("tokens"), F.col("truth").cast("string").alias("truth"))


def planted_items(spark: SparkSession, n: int, m: int, k: int, domain: int = DOMAIN, low: float = 0.4, high: float = 0.8, seed: int = 1) -> DataFrame:
    return planted(spark.range(n), "id", m, k, domain, low, high, seed)


def portable_planted(ids: DataFrame, item_id: str, m: int, k: int, domain: int, seed: int = 1) -> DataFrame:
    """The same idea on MD5, for the same numbers in another SQL engine (small inputs)."""
    from bandwagon.functions.hashing import md5_long

    base = ids.select(F.col(item_id).cast("long").alias("item_id"), (md5_long(F.concat(F.lit(f"{seed}/c/"), F.col(item_id).cast("string"))) % k).cast("int").alias("c"))
    share = 40 + md5_long(F.concat(F.lit(f"{seed}/s/"), F.col("c").cast("string"))) % 41

    def value(j: Column) -> Column:
        covered = md5_long(F.concat(F.lit(f"{seed}/r/"), F.col("c").cast("string"), F.lit("/"), j.cast("string"))) % 100 < share
        fixed = md5_long(F.concat(F.lit(f"{seed}/f/"), F.col("c").cast("string"), F.lit("/"), j.cast("string"))) % domain
        free = md5_long(F.concat(F.lit(f"{seed}/v/"), F.col("item_id").cast("string"), F.lit("/"), j.cast("string"))) % domain
        return F.concat(F.lit("a"), j.cast("string"), F.lit("="), F.when(covered, fixed).otherwise(free).cast("string"))

    return base.select("item_id", F.transform(F.sequence(F.lit(0), F.lit(m - 1)), value).alias("tokens"), F.lit(m).alias("width"), F.col("c").cast("string").alias("truth"))
