"""What a centroid method has to offer for its search to be shortened: distance, centroids, hashing, full search."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Protocol

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bandwagon.functions import distance as D
from bandwagon.functions.hashing import AffineFamily, Family, Xx64Family, present_only, sign_signatures, signatures
from bandwagon.operators import assign, cells, centroids, index


class CentroidProblem(Protocol):
    """Items are (item_id, tokens); centroids are (cluster_id, mode)."""

    def distance(self, item: Column, centroid: Column) -> Column: ...

    def update(self, items: DataFrame, labels: DataFrame) -> DataFrame: ...

    def signatures(self, items: DataFrame, n: int, seed: int) -> DataFrame: ...

    def full_search(self, items: DataFrame, modes: DataFrame, labels: DataFrame | None) -> DataFrame: ...

    def short_search(self, items: DataFrame, open_: DataFrame, labels: DataFrame, modes: DataFrame) -> DataFrame:
        """Argmin over shortlists.  items: item_id, tokens, keys; open_: buckets of several clusters (written)."""
        return assign.assign_lists(items, index.lists_of(items, open_), labels, modes, self.distance)


@dataclass(frozen=True)
class Categorical:
    """Modes and mismatches of aligned attributes.  family: affine (portable) or xx64 (large vocabularies)."""

    family: str = "affine"
    form: str = "match"  # full search: match, dense, cross, postings

    def distance(self, item: Column, centroid: Column) -> Column:
        return D.mismatch(item, centroid)

    def update(self, items: DataFrame, labels: DataFrame) -> DataFrame:
        return centroids.modes(cells.unpacked(items), labels)

    def short_search(self, items: DataFrame, open_: DataFrame, labels: DataFrame, modes: DataFrame) -> DataFrame:
        if type(self) is Categorical:  # aligned attributes have a kernel
            found = assign.assign_listed(items, open_, labels, modes)
            if found is not None:
                return found
        return CentroidProblem.short_search(self, cells.unpacked(items), open_, labels, modes.frame() if isinstance(modes, assign.HeldModes) else modes)

    def hash_family(self, n: int, seed: int) -> Family:
        return AffineFamily(n, seed) if self.family == "affine" else Xx64Family(n, seed)

    def signatures(self, items: DataFrame, n: int, seed: int) -> DataFrame:
        return signatures(items.select("item_id", "tokens"), self.hash_family(n, seed))

    def full_search(self, items: DataFrame, modes: DataFrame, labels: DataFrame | None) -> DataFrame:
        if self.form == "postings":
            return assign.assign_by_postings(items, modes, labels)
        if self.form == "cross":
            return assign.assign_cross(items, modes, labels, self.distance)
        return assign.assign_exhaustive(items, modes, labels, self.form == "dense")


@dataclass(frozen=True)
class Presence(Categorical):
    """Sets of present words: absent words agree without being stored; a word is in the mode if over half of the members have it."""

    absent_suffix: str | None = "-0"

    def distance(self, item: Column, centroid: Column) -> Column:
        return D.presence_mismatch(item, centroid)

    def update(self, items: DataFrame, labels: DataFrame) -> DataFrame:
        return centroids.presence_modes(items, labels)

    def signatures(self, items: DataFrame, n: int, seed: int) -> DataFrame:
        shown = items.select("item_id", present_only(F.col("tokens"), self.absent_suffix).alias("tokens"))
        return signatures(shown, self.hash_family(n, seed))

    def full_search(self, items: DataFrame, modes: DataFrame, labels: DataFrame | None) -> DataFrame:
        """Distance |x| + |q| - 2 common, by a kernel; where the modes are too large to broadcast, common words by an equi-join.

        There clusters without a common word compete by |q| alone.
        """
        if self.form != "postings":
            found = assign.assign_sets(items, modes, labels)
            if found is not None:
                return found
        left = items.select("item_id", F.explode("tokens").alias("w"))
        right = modes.select("cluster_id", F.explode("mode").alias("w"))
        common = left.join(right, "w").groupBy("item_id", "cluster_id").agg(F.count(F.lit(1)).cast("int").alias("common"))
        sizes = modes.select("cluster_id", F.size("mode").alias("q"))
        smallest = sizes.agg(F.min(F.struct("q", "cluster_id")).alias("s"))  # one row
        met = common.join(F.broadcast(sizes) if assign.fits_broadcast(sizes) else sizes, "cluster_id").select("item_id", "cluster_id", (F.col("q") - 2 * F.col("common")).alias("gain"))
        other = items.select("item_id").crossJoin(F.broadcast(smallest)).select("item_id", F.col("s.cluster_id").alias("cluster_id"), F.col("s.q").alias("gain"))
        if labels is not None:
            own = labels.select("item_id", F.col("cluster_id").alias("old"))
            stay = own.join(sizes, F.col("old") == F.col("cluster_id")).select("item_id", "cluster_id", F.col("q").alias("gain"))
            rows = met.unionByName(other).unionByName(stay).groupBy("item_id", "cluster_id").agg(F.min("gain").alias("gain")).join(own, "item_id")
            order = F.struct("gain", (F.col("cluster_id") != F.col("old")).cast("int").alias("other"), "cluster_id")
        else:
            rows, order = met.unionByName(other), F.struct("gain", "cluster_id")
        best = rows.groupBy("item_id").agg(F.min(order).alias("x"))
        return items.select("item_id", F.size("tokens").alias("n")).join(best, "item_id").select("item_id", "x.cluster_id", (F.col("n") + F.col("x.gain")).cast("int").alias("distance"))


@dataclass(frozen=True)
class Numeric(Categorical):
    """Vectors, squared distance, means; buckets from signs of random projections."""

    def distance(self, item: Column, centroid: Column) -> Column:
        return D.squared_distance(item, centroid)

    def update(self, items: DataFrame, labels: DataFrame) -> DataFrame:
        return centroids.means(items, labels)

    def signatures(self, items: DataFrame, n: int, seed: int) -> DataFrame:
        return sign_signatures(items.select("item_id", "tokens"), n, seed, "tokens")

    def full_search(self, items: DataFrame, modes: DataFrame, labels: DataFrame | None) -> DataFrame:
        return assign.assign_vectors(items, modes, labels, 1.0, self.distance)


@dataclass(frozen=True)
class Mixed(Categorical):
    """tokens is a struct (cats, nums): mismatches plus gamma times the squared distance; buckets from both kinds."""

    gamma: float = 1.0

    def distance(self, item: Column, centroid: Column) -> Column:
        return D.mismatch(item.cats, centroid.cats) + self.gamma * D.squared_distance(item.nums, centroid.nums)

    def update(self, items: DataFrame, labels: DataFrame) -> DataFrame:
        cats = centroids.modes(items.select("item_id", F.col("tokens.cats").alias("tokens")), labels)
        nums = centroids.means(items.select("item_id", F.col("tokens.nums").alias("tokens")), labels).withColumnRenamed("mode", "nums")
        return cats.join(nums, "cluster_id").select("cluster_id", F.struct(F.col("mode").alias("cats"), "nums").alias("mode"))

    def signatures(self, items: DataFrame, n: int, seed: int) -> DataFrame:
        """Half of the functions read the categories, half the signs."""
        half = n // 2
        cats = signatures(items.select("item_id", F.col("tokens.cats").alias("tokens")), self.hash_family(n - half, seed)).select("item_id", F.col("signature").alias("a"))
        nums = sign_signatures(items.select("item_id", F.col("tokens.nums").alias("tokens")), half, seed, "tokens").select("item_id", F.col("signature").alias("b"))
        return cats.join(nums, "item_id").select("item_id", F.concat("a", "b").alias("signature"))

    def full_search(self, items: DataFrame, modes: DataFrame, labels: DataFrame | None) -> DataFrame:
        return assign.assign_vectors(items, modes, labels, self.gamma, self.distance)
