"""Collision probabilities, error bounds and the choice of bands, as columns.

s: similarity, b: bands, r: rows of a band, q: similar members of a cluster, m: attributes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _c(x: Column | float | str) -> Column:
    return x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(x)


def pair_probability(s: Column | float, b: Column | float, r: Column | float) -> Column:
    """Two items with similarity s share at least one bucket."""
    return 1 - F.pow(1 - F.pow(_c(s), _c(r)), _c(b))


def threshold(b: Column | float, r: Column | float) -> Column:
    """Where the curve over s is steepest, (1/b)^(1/r)."""
    return F.pow(1 / _c(b), 1 / _c(r))


def half_point(b: Column | float, r: Column | float) -> Column:
    """The similarity with a collision probability of exactly one half."""
    return F.pow(1 - F.pow(F.lit(0.5), 1 / _c(b)), 1 / _c(r))


def cluster_probability(s: Column | float, b: Column | float, r: Column | float, q: Column | float) -> Column:
    """At least one of q such members collides, so the cluster is found."""
    return 1 - F.pow(1 - pair_probability(s, b, r), _c(q))


def min_similarity(m: Column | float) -> Column:
    """Two items of m attributes that agree on one."""
    return 1 / (2 * _c(m) - 1)


def min_similarity_sets(x: Column | float, y: Column | float) -> Column:
    """The same once absent values are dropped: sets of sizes x and y with one common token."""
    return 1 / (_c(x) + _c(y) - 1)


def miss_bound(m: Column | float, b: Column | float, r: Column | float) -> Column:
    """The best cluster is missed, given one member that agrees on one attribute."""
    return F.pow(1 - F.pow(min_similarity(m), _c(r)), _c(b))


def miss_bound_cluster(m: Column | float, b: Column | float, r: Column | float, size: Column | float) -> Column:
    """The same for a cluster of ``size`` such members, taken as independent."""
    return F.pow(miss_bound(m, b, r), _c(size))


#: Fixed values: (bands, rows, similarities) of the two probability tables; 10 similar members each.
PROBABILITY_GRID = (
    (10, 1, (0.01, 0.1, 0.2, 0.5)),
    (100, 1, (0.001, 0.01, 0.1, 0.5, 0.8)),
    (800, 1, (0.0001, 0.001, 0.01, 0.1)),
    (10, 5, (0.1, 0.2, 0.5, 0.8)),
    (100, 5, (0.1, 0.5)),
    (800, 5, (0.1, 0.2, 0.3)),
)


def probability_grid(spark: SparkSession, members: int = 10) -> DataFrame:
    rows = [(b, r, s) for b, r, many in PROBABILITY_GRID for s in many]
    grid = spark.createDataFrame(rows, "bands int, rows int, similarity double")
    return grid.select("bands", "rows", "similarity", pair_probability(F.col("similarity"), F.col("bands"), F.col("rows")).alias("pair"), cluster_probability(F.col("similarity"), F.col("bands"), F.col("rows"), members).alias("cluster"))


def choose_bands(spark: SparkSession, s: float, members: int, target: float, max_hashes: int = 200, max_rows: int = 6) -> DataFrame:
    """The setting with the fewest hash functions that finds a cluster with probability ``target``; of equal ones that with more rows.

    More rows mean smaller buckets, so ties go to the cheaper index.
    """
    grid = spark.range(1, max_hashes + 1).select(F.col("id").cast("int").alias("bands")).crossJoin(spark.range(1, max_rows + 1).select(F.col("id").cast("int").alias("rows")))
    fit = grid.where(F.col("bands") * F.col("rows") <= max_hashes).withColumn("probability", cluster_probability(F.lit(s), F.col("bands"), F.col("rows"), members)).where(F.col("probability") >= target)
    best = fit.select(F.min(F.struct((F.col("bands") * F.col("rows")).alias("hashes"), (-F.col("rows")).alias("order"), "bands", "rows", "probability")).alias("x"))
    return best.select("x.hashes", "x.bands", "x.rows", "x.probability")


def probabilities(seen: DataFrame, members: int = 10) -> DataFrame:
    """seen (with a column similarity) at each setting of the grid: bands, rows, pair and cluster are added."""
    settings = F.explode(F.array(*(F.struct(F.lit(b).alias("bands"), F.lit(r).alias("rows")) for b, r, _ in PROBABILITY_GRID)))
    wide = seen.withColumn("s", settings).select("s.bands", "s.rows", *seen.columns)
    args = (F.col("similarity"), F.col("bands"), F.col("rows"))
    return wide.withColumns({"pair": pair_probability(*args), "cluster": cluster_probability(*args, members)})


def choose_each(needs: DataFrame, members: int, target: float, max_hashes: int = 200, max_rows: int = 6) -> DataFrame:
    """choose_bands for each similarity of needs, which has a row for each; those that no setting fits are left out."""
    fits = [F.struct(F.lit(b * r).alias("hashes"), F.lit(-r).alias("order"), F.lit(b).alias("bands"), F.lit(r).alias("rows")) for r in range(1, max_rows + 1) for b in range(1, max_hashes // r + 1)]
    wide = needs.withColumn("s", F.explode(F.array(*fits))).select(*needs.columns, "s")
    fit = wide.withColumn("probability", cluster_probability(F.col("similarity"), F.col("s.bands"), F.col("s.rows"), members)).where(F.col("probability") >= target)
    best = fit.groupBy(*needs.columns).agg(F.min(F.struct("s", "probability")).alias("x"))
    return best.select(*needs.columns, "x.s.hashes", "x.s.bands", "x.s.rows", "x.probability")
