"""Seeds and modes.

Modes are kept packed, one row a cluster with an array aligned like the items' tokens.  Ties go to the higher
count, then the smaller value.  A cluster that lost all its items keeps its last mode.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bandwagon.functions.hashing import md5_long
from bandwagon.operators.cells import cells_of, is_packed, unpacked


def seed_random(items: DataFrame, k: int, seed: int = 1, tokens: str = "tokens") -> DataFrame:
    """cluster_id, mode: k items in the order of a hash of (seed, item_id); a top-k, no sort of all items."""
    order = md5_long(F.concat(F.lit(f"{seed}:"), F.col("item_id").cast("string")), 15)
    chosen = items.select("item_id", F.col(tokens).alias("mode"), order.alias("o")).orderBy("o", "item_id").limit(k)
    return _numbered(chosen, "o", "item_id")


def seed_by_ids(items: DataFrame, k: int, seed: int = 1, tokens: str = "tokens") -> DataFrame:
    """seed_random where no two items have the same id: only ids are put in order, and their k numbers go to the items."""
    order = md5_long(F.concat(F.lit(f"{seed}:"), F.col("item_id").cast("string")), 15)
    chosen = items.select("item_id", order.alias("o")).orderBy("o", "item_id").limit(k)
    numbers = chosen.select("item_id", (F.row_number().over(Window.orderBy("o", "item_id")) - 1).cast("int").alias("cluster_id"))
    few = F.broadcast(numbers) if 32 * k <= 64 << 20 else numbers
    return unpacked(items.select("item_id", F.col(tokens).alias("mode")).join(few, "item_id").select("cluster_id", "mode"), "mode")


def _numbered(chosen: DataFrame, *by: str) -> DataFrame:
    """k rows only, so one task numbers them."""
    return chosen.select((F.row_number().over(Window.orderBy(*by)) - 1).cast("int").alias("cluster_id"), "mode")


def seed_given(items: DataFrame, ids: list[int], tokens: str = "tokens") -> DataFrame:
    """The items with these ids, in their order."""
    place = F.array_position(F.array(*(F.lit(i).cast("long") for i in ids)), F.col("item_id"))
    return items.where(F.col("item_id").isin(ids)).select((place - 1).cast("int").alias("cluster_id"), F.col(tokens).alias("mode"))


def seed_distinct(items: DataFrame, k: int, tokens: str = "tokens") -> DataFrame:
    """The first k distinct items by id: no two seeds are alike."""
    first = items.groupBy(tokens).agg(F.min("item_id").alias("item_id"))
    return _numbered(first.select("item_id", F.col(tokens).alias("mode")).orderBy("item_id").limit(k), "item_id")


def seed_sample(items: DataFrame, k: int, fraction: float, seed: int = 1, tokens: str = "tokens") -> DataFrame:
    """k items of a sample by hash, in another hash order: cheaper than an order of all items, and the same for any partitioning."""
    drawn = md5_long(F.concat(F.lit(f"{seed}/sample/"), F.col("item_id").cast("string"))) < int(fraction * (1 << 32))
    return seed_random(items.where(drawn), k, seed, tokens)


def votes(items: DataFrame, labels: DataFrame, tokens: str = "tokens") -> DataFrame:
    """cluster_id, pos, token, votes."""
    rows = items.select("item_id", F.col(tokens).alias("t")).join(labels.select("item_id", "cluster_id").hint("shuffle_hash"), "item_id")
    return rows.select("cluster_id", F.posexplode("t").alias("pos", "token")).groupBy("cluster_id", "pos", "token").agg(F.count(F.lit(1)).alias("votes"))


def vote_delta(moved: DataFrame) -> DataFrame:
    """Signed votes of moves.  moved: item tokens ``t`` with old_cluster and new_cluster; only these are exploded."""
    out = moved.select(F.col("old_cluster").alias("cluster_id"), F.lit(-1).cast("long").alias("votes"), F.posexplode("t").alias("pos", "token"))
    into = moved.select(F.col("new_cluster").alias("cluster_id"), F.lit(1).cast("long").alias("votes"), F.posexplode("t").alias("pos", "token"))
    signed = out.unionByName(into).groupBy("cluster_id", "pos", "token").agg(F.sum("votes").alias("votes"))
    return signed.select("cluster_id", "pos", "token", "votes")


def summed_votes(signed: DataFrame) -> DataFrame:
    return signed.groupBy("cluster_id", "pos", "token").agg(F.sum("votes").alias("votes")).where("votes > 0")


def apply_vote_delta(old: DataFrame, moved: DataFrame) -> DataFrame:
    """Votes after moves."""
    return summed_votes(old.select("cluster_id", "pos", "token", "votes").unionByName(vote_delta(moved)))


def modes_from_votes(counted: DataFrame) -> DataFrame:
    """cluster_id, mode."""
    best = counted.groupBy("cluster_id", "pos").agg(F.min(F.struct((-F.col("votes")).alias("order"), F.col("token").isNull().alias("last"), "token")).alias("x"))
    packed = best.groupBy("cluster_id").agg(F.sort_array(F.collect_list(F.struct("pos", "x.token"))).alias("cells"))
    return packed.select("cluster_id", F.transform("cells", lambda c: c.token).alias("mode"))


def kept_when_empty(new: DataFrame, old: DataFrame) -> DataFrame:
    """new modes, and the old ones of clusters without items."""
    both = old.select("cluster_id", F.col("mode").alias("before")).join(new, "cluster_id", "left")
    return both.select("cluster_id", F.coalesce("mode", "before").alias("mode"))


def modes(items: DataFrame, labels: DataFrame, tokens: str = "tokens") -> DataFrame:
    return modes_from_votes(votes(items, labels, tokens))


#: packed_modes is taken for so many items a cluster and so many cells at most: even one cluster of all items fits a task then.
PACKED_MEMBERS, PACKED_CELLS = 64, 1 << 26
def packs(items: DataFrame, n: int, k: int) -> bool:
    """Whether packed_modes serves: integers, small clusters, few cells."""
    if not (is_packed(items) or items.schema["tokens"].dataType.elementType.typeName() == "long") or not 0 < n <= PACKED_MEMBERS * k:
        return False
    if not hasattr(items, "_width"):
        size = F.floor(F.octet_length("tokens") / 4) if is_packed(items) else F.size("tokens")
        items._width = items.select(size.alias("m")).first().m  # all items have the same attributes
    return n * items._width <= PACKED_CELLS


def packed_modes(items: DataFrame, labels: DataFrame, raw: bool = False) -> DataFrame:
    """The same as modes, for tokens that are longs or packed: items move as bytes, a batch's items for one group in one row, and a kernel counts.

    raw: a row a group, of clusters and cells as bytes, for packed items.
    """
    if raw and not is_packed(items):
        raise ValueError("only packed items have raw modes")
    rows = items.select("item_id", F.col("tokens").alias("t")).join(labels.select("item_id", "cluster_id").hint("shuffle_hash"), "item_id").select("cluster_id", "t")
    parts = 4 * int(items.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, column = batch.num_rows, batch.column(1)
            if not n:
                continue
            if pa.types.is_binary(column.type):
                gaps, cells = None, cells_of(column)
            else:
                values = column.flatten()
                gaps = values.is_null().to_numpy(zero_copy_only=False).reshape(n, -1) if values.null_count else None
                cells = values.fill_null(0).to_numpy().astype(np.int64).reshape(n, -1)
            if cells.dtype.itemsize == 8 and (not cells.size or cells.min() >= np.iinfo(np.int32).min and cells.max() <= np.iinfo(np.int32).max):
                cells = cells.astype("<i4")  # half the bytes
            clusters = batch.column(0).to_numpy().astype("<i4")
            part = clusters % parts
            out = []
            for p in np.unique(part).tolist():
                own = np.flatnonzero(part == p)
                out.append((p, cells.shape[1], clusters[own].tobytes(), cells[own].tobytes(), None if gaps is None else gaps[own].tobytes()))
            kinds = (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out, strict=True), kinds, strict=True)], names=["part", "width", "clusters", "cells", "gaps"])

    def count(group: pa.Table) -> pa.Table:
        m = group.column("width")[0].as_py()
        clusters, cells, gaps = [], [], []
        for c, x, g in zip(*(group.column(name).to_pylist() for name in ("clusters", "cells", "gaps")), strict=True):
            clusters.append(np.frombuffer(c, "<i4"))
            cells.append(np.frombuffer(x, "<i4" if len(x) == 4 * m * len(clusters[-1]) else "<i8").reshape(-1, m))
            gaps.append(np.zeros(cells[-1].shape, bool) if g is None else np.frombuffer(g, bool).reshape(-1, m))
        none = np.concatenate(gaps) if any(g is not None for g in group.column("gaps").to_pylist()) else None
        cells = np.concatenate(cells)
        ids, cluster = np.unique(np.concatenate(clusters), return_inverse=True)
        out, empty = np.empty((len(ids), m), np.int64), np.zeros((len(ids), m), bool)
        for j in range(m):
            column = cells[:, j].astype(np.int64)
            low, high = int(column.min()), int(column.max())
            near = (high - low + 2) * max(len(ids), len(column)) < 1 << 62
            known, code = (None, column - low) if near else np.unique(column, return_inverse=True)
            span = high - low + 2 if near else len(known) + 1
            if none is not None:
                code = np.where(none[:, j], span - 1, code)  # null: after all others
            keys = np.sort(cluster * span + code)
            head = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
            votes = np.diff(np.append(head, len(keys)))
            kinds = keys[head]
            first = np.searchsorted(kinds, np.arange(len(ids)) * span)
            best = -np.maximum.reduceat(votes * span - kinds % span, first) % span  # most votes, then the smallest value
            empty[:, j] = best == span - 1
            out[:, j] = np.where(empty[:, j], 0, best + low) if near else known[np.minimum(best, len(known) - 1)]
        if raw:
            return pa.table({"clusters": pa.array([ids.astype("<i4").tobytes()], pa.binary()), "cells": pa.array([out.astype("<i4").tobytes()], pa.binary())})
        modes = pa.ListArray.from_arrays(pa.array(np.arange(len(ids) + 1) * m, pa.int32()), pa.array(out.ravel(), mask=empty.ravel()))
        return pa.table({"cluster_id": pa.array(ids, pa.int32()), "mode": modes})

    sent = rows.mapInArrow(pack, "part int, width int, clusters binary, cells binary, gaps binary")
    return sent.groupBy("part").applyInArrow(count, "clusters binary, cells binary" if raw else "cluster_id int, mode array<bigint>")


def presence_modes(items: DataFrame, labels: DataFrame, tokens: str = "tokens") -> DataFrame:
    """For set items: the words that over half of the members have. A cluster of only empty sets has an empty mode."""
    rows = items.select("item_id", F.col(tokens).alias("t")).join(labels.select("item_id", "cluster_id"), "item_id")
    sizes = rows.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("size"))
    counted = rows.select("cluster_id", F.explode("t").alias("word")).groupBy("cluster_id", "word").agg(F.count(F.lit(1)).alias("n"))
    half = counted.join(sizes, "cluster_id").where("2 * n > size").groupBy("cluster_id").agg(F.sort_array(F.collect_list("word")).alias("mode"))
    return sizes.join(half, "cluster_id", "left").select("cluster_id", F.coalesce("mode", F.expr("cast(array() as array<string>)")).alias("mode"))


def category_frequency(items: DataFrame, tokens: str = "tokens") -> DataFrame:
    """pos, token, share of the items."""
    n = items.select(F.posexplode(tokens).alias("pos", "token")).groupBy("pos", "token").agg(F.count(F.lit(1)).alias("n"))
    return n.select("pos", "token", "n", (F.col("n") / F.sum("n").over(Window.partitionBy("pos"))).alias("frequency"))


def beaten_modes(items: DataFrame, labels: DataFrame, centroids: DataFrame, tokens: str = "tokens") -> DataFrame:
    """(cluster_id, pos) where some category has more votes than the mode's: none for true modes."""
    counted = votes(items, labels, tokens)
    top = counted.groupBy("cluster_id", "pos").agg(F.max("votes").alias("top"))
    own = centroids.select("cluster_id", F.posexplode("mode").alias("pos", "value"))
    has = own.join(top, ["cluster_id", "pos"]).join(counted.withColumnsRenamed({"cluster_id": "c", "pos": "p"}), (F.col("cluster_id") == F.col("c")) & (F.col("pos") == F.col("p")) & F.col("value").eqNullSafe(F.col("token")), "left")
    return has.where(F.coalesce("votes", F.lit(0)) < F.col("top")).select("cluster_id", "pos")


def means(items: DataFrame, labels: DataFrame, vector: str = "tokens") -> DataFrame:
    """Mean centroids, for numeric items."""
    rows = items.select("item_id", F.col(vector).alias("v")).join(labels.select("item_id", "cluster_id"), "item_id")
    cells = rows.select("cluster_id", F.posexplode("v").alias("pos", "x")).groupBy("cluster_id", "pos").agg(F.avg("x").alias("x"))
    packed = cells.groupBy("cluster_id").agg(F.sort_array(F.collect_list(F.struct("pos", "x"))).alias("cells"))
    return packed.select("cluster_id", F.transform("cells", lambda c: c.x).alias("mode"))
