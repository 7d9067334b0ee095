"""The bucket index and shortlists.

Buckets hold clusters, not items: only (band, bucket, cluster) is kept, collapsed before the shuffle, so a
bucket of a billion items of one cluster is one row and no item is ever paired with another.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bandwagon.functions.hashing import AffineFamily, Family, affine_minima, bands, signatures, xx64_int, xx64_long
from bandwagon.operators.cells import cells_of
from bandwagon.sources.tables import fits_broadcast

#: So many keys of items are grouped by a kernel, at most: even one bucket of all of them fits a task then.
PACKED_KEYS = 1 << 24
#: Keys that are looked at in keys_met_packed, and largest broadcast of their digests, in bytes.
PACKED_DIGESTS, DIGEST_BYTES = 1 << 26, 64 << 20


def band_rows(items: DataFrame, family: Family, b: int, r: int, tokens: str = "tokens") -> DataFrame:
    """item_id, band, bucket; made once for all passes. Items without a present token have none."""
    if family.n != b * r:
        raise ValueError(f"{b} bands of {r} rows need {b * r} hash functions, not {family.n}")
    return from_signatures(signatures(items.select("item_id", tokens), family, tokens), b, r)


def from_signatures(signed: DataFrame, b: int, r: int) -> DataFrame:
    """The first b * r minima of longer signatures serve as well."""
    return packed_bands(signed, b, r).select("item_id", F.explode("buckets").alias("x")).select("item_id", "x.band", "x.bucket")


def packed_bands(signed: DataFrame, b: int, r: int) -> DataFrame:
    """item_id, buckets (an array of band and bucket): one row an item."""
    return signed.where("signature is not null").select("item_id", bands(F.col("signature"), b, r).alias("buckets"))


def band_keys(signature: Column, b: int, r: int) -> Column:
    """array<long>: one key a band, a 64-bit hash of the band's number and its r minima, for the loop's own index."""
    keys = F.transform(F.sequence(F.lit(0), F.lit(b - 1)), lambda i: F.xxhash64(i, F.slice(signature, i * r + 1, r)))
    return F.when(signature.isNotNull(), keys)


def packed_keys(items: DataFrame, family: AffineFamily, b: int, r: int) -> DataFrame:
    """item_id, keys of packed items: band_keys of their signatures, in one kernel that gives nothing but the keys."""
    start = np.array([42], np.uint64)

    def key(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cells, n = cells_of(batch.column(1)), batch.num_rows
            if not n:
                continue
            bases = (cells.astype(np.int64) % family.prime).ravel()
            minima = affine_minima(bases, np.arange(n) * cells.shape[1], family)
            made = np.empty((n, b), np.uint64)
            for i in range(b):
                h = xx64_int(np.array([i]), start)
                for j in range(i * r, i * r + r):
                    h = xx64_long(minima[:, j], h)
                made[:, i] = h
            keys = pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * b, pa.int32()), pa.array(made.view(np.int64).ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), keys], names=["item_id", "keys"])

    return items.select("item_id", "tokens").mapInArrow(key, "item_id long, keys array<bigint>")


def shared_keys(signed: DataFrame, b: int, r: int) -> DataFrame:
    """item_id, keys: of each item the keys that another item has as well.  What stands alone never adds a cluster."""
    return keys_met(signed.where("signature is not null").select("item_id", band_keys(F.col("signature"), b, r).alias("keys")))


def keys_met(packed: DataFrame) -> DataFrame:
    """shared_keys from item_id, keys (of all bands)."""
    flat = packed.select("item_id", F.explode("keys").alias("key"))
    several = flat.groupBy("key").agg(F.min("item_id").alias("low"), F.max("item_id").alias("high")).where("low < high").select("key")
    return flat.join(several, "key", "left_semi").groupBy("item_id").agg(F.collect_list("key").alias("keys"))


def _dealt(batches: Iterator, parts: int, *columns: str) -> Iterator[pa.RecordBatch]:
    """Rows (part, bytes of each column) from (parts of the rows, columns as arrays)."""
    for part, arrays in batches:
        order = np.argsort(part, kind="stable")
        edges = np.searchsorted(part[order], np.arange(parts + 1))
        some = np.flatnonzero(np.diff(edges))
        arrays = [x[order] for x in arrays]
        packed = [pa.array([x[edges[p] : edges[p + 1]].tobytes() for p in some], pa.binary()) for x in arrays]
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), *packed], names=["part", *columns])


def _joined(group: pa.Table, name: str, kind: str) -> np.ndarray:
    return np.frombuffer(b"".join(group.column(name).to_pylist()), kind)


def keys_met_packed(signed: DataFrame, entries: int) -> DataFrame | None:
    """keys_met without the keys that surely stand alone, in which no key moves: item_id, keys.

    32-bit digests of the keys are sent as bytes, and those found twice are broadcast.  A key alone whose digest meets another's
    stays, which costs room but adds no cluster.  None where the keys or the digests are too many.
    """
    if entries > PACKED_DIGESTS:
        return None
    parts = 4 * int(signed.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def digests(keys: np.ndarray) -> np.ndarray:
        return (keys.view(np.uint64) >> np.uint64(32)).astype(np.uint32)

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made = (digests(batch.column(0).flatten().to_numpy()) for batch in batches)
        yield from _dealt(((((x.astype(np.uint64) * np.uint64(parts)) >> np.uint64(32)).astype(np.int64), [x]) for x in made), parts, "digests")

    def twice(group: pa.Table) -> pa.Table:
        x = np.sort(_joined(group, "digests", "<u4"))
        same = np.unique(x[1:][x[1:] == x[:-1]])
        return pa.table({"n": pa.array([len(same)], pa.int64()), "digests": pa.array([same.tobytes()], pa.binary())})

    found = signed.where("keys is not null").select("keys").mapInArrow(send, "part int, digests binary").groupBy("part").applyInArrow(twice, "n long, digests binary")
    table = found.toArrow()  # 4 bytes a key at most, of PACKED_DIGESTS keys
    shared = np.sort(np.frombuffer(b"".join(table.column("digests").to_pylist()), "<u4"))
    if shared.nbytes > DIGEST_BYTES:
        return None
    known = signed.sparkSession.sparkContext.broadcast(shared)

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shared = known.value
        for batch in batches:
            lists = batch.column(1)
            keys = lists.flatten().to_numpy()
            row = np.repeat(np.arange(batch.num_rows), np.nan_to_num(lists.value_lengths().to_numpy(zero_copy_only=False)).astype(np.int64))
            own = digests(keys)
            met = shared[np.minimum(np.searchsorted(shared, own), len(shared) - 1)] == own if len(shared) else np.zeros(len(own), bool)
            sizes = np.bincount(row[met], minlength=batch.num_rows)
            made = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32()), pa.array(keys[met]))
            yield pa.RecordBatch.from_arrays([batch.column(0), made], names=["item_id", "keys"])

    return signed.select("item_id", "keys").mapInArrow(keep, "item_id long, keys array<bigint>").where("size(keys) > 0")


def open_buckets_packed(keyed: DataFrame, labels: DataFrame) -> DataFrame:
    """open_buckets by a kernel: keys and clusters move as bytes, a batch's pairs for one group in one row."""
    own = labels.select("item_id", "cluster_id").hint("shuffle_hash")
    rows = keyed.select("item_id", "keys").where("keys is not null").join(own, "item_id").select("keys", "cluster_id")
    parts = 4 * int(keyed.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
        for batch in batches:
            keys = batch.column(0).flatten().to_numpy()
            clusters = np.repeat(batch.column(1).to_numpy(), batch.column(0).value_lengths().to_numpy())
            yield (keys.view(np.uint64) % np.uint64(parts)).astype(np.int64), [keys, clusters.astype("<i4")]

    def gather(group: pa.Table) -> pa.Table:
        keys, clusters = _joined(group, "keys", "<i8"), _joined(group, "clusters", "<i4")
        order = np.argsort(keys)
        keys, clusters = keys[order], clusters[order]
        head = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        several = np.minimum.reduceat(clusters, head) < np.maximum.reduceat(clusters, head)
        sizes = np.diff(np.append(head, len(keys)))
        some = np.repeat(several, sizes)
        bucket, own = np.repeat(np.arange(int(several.sum())), sizes[several]), clusters[some].astype(np.int64)
        both = np.unique(bucket << 32 | own)  # clusters are not negative
        lengths = np.bincount(both >> 32, minlength=int(several.sum()))
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(lengths)]), pa.int32()), pa.array((both & 0xFFFFFFFF).astype(np.int32)))
        return pa.table({"key": pa.array(keys[head[several]], pa.int64()), "clusters": lists})

    sent = rows.mapInArrow(lambda batches: _dealt(pairs(batches), parts, "keys", "clusters"), "part int, keys binary, clusters binary")
    return sent.groupBy("part").applyInArrow(gather, "key long, clusters array<int>")


def open_buckets(keyed: DataFrame, labels: DataFrame, spread: bool = False) -> DataFrame:
    """key, clusters: the buckets whose items lie in several clusters; the others add nothing to a shortlist but the own cluster.

    keyed: item_id, keys.  The smallest and the largest cluster of a key tell which ones are wanted.  Sets are collapsed
    before the shuffle; ``spread`` first deals the clusters of a key to many tasks, for keys that stand in a large share
    of the items.
    """
    own = labels.select("item_id", "cluster_id").hint("shuffle_hash")  # both lie by item_id: a bucket's labels, no sort of the items
    rows = keyed.select("item_id", "keys").join(own, "item_id").select(F.explode("keys").alias("key"), "cluster_id")
    shared = rows.groupBy("key").agg(F.min("cluster_id").alias("low"), F.max("cluster_id").alias("high")).where("low < high").select("key")
    few = rows.join(shared, "key", "left_semi")
    if spread:
        few = few.distinct()
    return few.groupBy("key").agg(F.collect_set("cluster_id").alias("clusters"))


def lists_of(keyed: DataFrame, open_: DataFrame) -> DataFrame:
    """item_id, found: the clusters of an item's open buckets, as one array.

    A broadcast index leaves the items where they are.  Beyond that size items and buckets meet by a shuffle on the key,
    in a join of both sides, so that AQE can split hot keys.
    """
    index = F.broadcast(open_) if fits_broadcast(open_) else open_.hint("merge")
    rows = keyed.select("item_id", F.explode("keys").alias("key")).join(index, "key")
    return rows.groupBy("item_id").agg(F.array_distinct(F.flatten(F.collect_list("clusters"))).alias("found"))


def _own(labels: DataFrame) -> DataFrame:
    """item_id, cluster_id for a join with rows of a band: by shuffle, as either side looks far smaller to the optimiser than it is in a hash table on the driver."""
    return labels.select("item_id", "cluster_id").hint("shuffle_hash")


def packed_index(packed: DataFrame, labels: DataFrame) -> DataFrame:
    """label_index from packed rows: the join with the labels moves one row an item instead of one a band."""
    rows = packed.join(_own(labels), "item_id").select("cluster_id", F.explode("buckets").alias("x"))
    return rows.groupBy("x.band", "x.bucket", "cluster_id").agg(F.count(F.lit(1)).alias("members"))


def label_index(rows: DataFrame, labels: DataFrame) -> DataFrame:
    """band, bucket, cluster_id, members: the index with the cluster of each item."""
    return rows.join(_own(labels), "item_id").groupBy("band", "bucket", "cluster_id").agg(F.count(F.lit(1)).alias("members"))


def shortlist_pairs(rows: DataFrame, index: DataFrame) -> DataFrame:
    """item_id, cluster_id: distinct clusters in the item's buckets."""
    return rows.join(index.select("band", "bucket", "cluster_id").hint("merge"), ["band", "bucket"]).select("item_id", "cluster_id").distinct()


def shortlists(rows: DataFrame, index: DataFrame, labels: DataFrame | None = None) -> DataFrame:
    """item_id, candidates (sorted).  With labels, items without buckets get their own cluster."""
    pairs = shortlist_pairs(rows, index)
    if labels is not None:
        pairs = pairs.unionByName(labels.select("item_id", "cluster_id"))
    return pairs.groupBy("item_id").agg(F.sort_array(F.collect_set("cluster_id")).alias("candidates"))


def shortlist_new(new_rows: DataFrame, new_ids: DataFrame, index: DataFrame) -> DataFrame:
    """item_id, candidates of items that aren't in the index; null where no bucket is known: those get a full search."""
    found = shortlist_pairs(new_rows, index).groupBy("item_id").agg(F.sort_array(F.collect_set("cluster_id")).alias("candidates"))
    return new_ids.select("item_id").join(found, "item_id", "left")


def candidate_pairs(rows: DataFrame) -> DataFrame:
    """Item pairs that share a bucket.  For near-copy work with selective bands and for tests; the engine never pairs items."""
    a = rows.select("band", "bucket", F.col("item_id").alias("left_id"))
    b = rows.select("band", "bucket", F.col("item_id").alias("right_id"))
    return a.join(b, ["band", "bucket"]).where("left_id < right_id").select("left_id", "right_id").distinct()


def representatives(items: DataFrame, tokens: str = "tokens") -> DataFrame:
    """item_id, tokens of the first item of each class of equal items."""
    return items.groupBy(tokens).agg(F.min("item_id").alias("item_id")).select("item_id", tokens)


def members(items: DataFrame, tokens: str = "tokens") -> DataFrame:
    """item_id, representative: the class of each item."""
    first = representatives(items, tokens).withColumnsRenamed({"item_id": "representative", tokens: "__same"})
    return items.join(first, F.col(tokens).eqNullSafe(F.col("__same"))).select("item_id", "representative")


def explain_shortlist(item_id: int, rows: DataFrame, labels: DataFrame) -> DataFrame:
    """Neighbours of one item: neighbour_id, cluster_id and the number of shared buckets."""
    own = rows.where(F.col("item_id") == item_id).select("band", "bucket")
    near = rows.join(F.broadcast(own), ["band", "bucket"]).groupBy("item_id").agg(F.count(F.lit(1)).alias("shared_buckets"))
    return near.join(labels.select("item_id", "cluster_id"), "item_id").withColumnRenamed("item_id", "neighbour_id")


def bucket_stats(rows: DataFrame, labels: DataFrame) -> DataFrame:
    """band, buckets, items, largest bucket, most clusters in a bucket."""
    per = rows.join(_own(labels), "item_id").groupBy("band", "bucket", "cluster_id").agg(F.count(F.lit(1)).alias("n")).groupBy("band", "bucket").agg(F.sum("n").alias("items"), F.count(F.lit(1)).alias("clusters"))
    return per.groupBy("band").agg(F.count(F.lit(1)).alias("buckets"), F.sum("items").alias("items"), F.max("items").alias("largest"), F.max("clusters").alias("most_clusters"))


def salted_index(rows: DataFrame, labels: DataFrame, salts: int = 16) -> DataFrame:
    """label_index in two steps for hot buckets: partial counts by salt first, then one row a cluster."""
    first = rows.join(_own(labels), "item_id").groupBy("band", "bucket", "cluster_id", F.pmod(F.xxhash64("item_id"), F.lit(salts)).alias("salt")).agg(F.count(F.lit(1)).alias("n"))
    return first.groupBy("band", "bucket", "cluster_id").agg(F.sum("n").alias("members"))
