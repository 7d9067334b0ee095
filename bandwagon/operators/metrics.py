"""Cost and accuracy measures."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bandwagon.functions.distance import mismatch


def set_cost(items: DataFrame, mode: DataFrame, distance: Callable[[Column, Column], Column] = mismatch) -> DataFrame:
    """Sum of distances of all items to one mode (a one-row frame)."""
    return items.crossJoin(F.broadcast(mode.select("mode"))).agg(F.sum(distance(F.col("tokens"), F.col("mode"))).alias("cost"))


def total_cost(items: DataFrame, labels: DataFrame, centroids: DataFrame, distance: Callable[[Column, Column], Column] = mismatch) -> DataFrame:
    """Sum of distances of items to their own centroids."""
    rows = items.select("item_id", "tokens").join(labels.select("item_id", "cluster_id"), "item_id").join(centroids.select("cluster_id", "mode"), "cluster_id")
    return rows.agg(F.sum(distance(F.col("tokens"), F.col("mode"))).alias("cost"))


def moves(before: DataFrame, after: DataFrame) -> DataFrame:
    both = before.select("item_id", F.col("cluster_id").alias("b")).join(after.select("item_id", F.col("cluster_id").alias("a")), "item_id")
    return both.agg(F.count_if(~F.col("a").eqNullSafe(F.col("b"))).alias("moves"), F.count(F.lit(1)).alias("items"))


def contingency(labels: DataFrame, truth: DataFrame) -> DataFrame:
    """cluster_id, truth, n."""
    return labels.select("item_id", "cluster_id").join(truth.select("item_id", "truth"), "item_id").groupBy("cluster_id", "truth").agg(F.count(F.lit(1)).alias("n"))


def purity(labels: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of items in the majority class of their cluster."""
    return contingency(labels, truth).groupBy("cluster_id").agg(F.max("n").alias("top"), F.sum("n").alias("n")).agg((F.sum("top") / F.sum("n")).alias("purity"), F.count(F.lit(1)).alias("clusters"))


def inverse_purity(labels: DataFrame, truth: DataFrame) -> DataFrame:
    return contingency(labels, truth).groupBy("truth").agg(F.max("n").alias("top"), F.sum("n").alias("n")).agg((F.sum("top") / F.sum("n")).alias("inverse_purity"), F.count(F.lit(1)).alias("classes"))


def entropy(labels: DataFrame, truth: DataFrame) -> DataFrame:
    """Mean entropy of the classes in a cluster, weighted by its size, in nats."""
    cells = contingency(labels, truth)
    sizes = cells.groupBy("cluster_id").agg(F.sum("n").alias("size"))
    rows = cells.join(sizes, "cluster_id")
    return rows.agg((-F.sum(F.col("n") * F.ln(F.col("n") / F.col("size"))) / F.sum("n")).alias("entropy"))


def nmi(labels: DataFrame, truth: DataFrame) -> DataFrame:
    """Mutual information over the mean of both entropies."""
    cells = contingency(labels, truth)
    c = cells.groupBy("cluster_id").agg(F.sum("n").alias("nc"))
    t = cells.groupBy("truth").agg(F.sum("n").alias("nt"))
    total = cells.agg(F.sum("n").alias("total"))
    full = cells.join(c, "cluster_id").join(t, "truth").crossJoin(F.broadcast(total))
    mutual = full.agg(F.sum(F.col("n") / F.col("total") * F.ln(F.col("n") * F.col("total") / (F.col("nc") * F.col("nt")))).alias("mi"))
    hc = c.crossJoin(F.broadcast(total)).agg((-F.sum(F.col("nc") / F.col("total") * F.ln(F.col("nc") / F.col("total")))).alias("hc"))
    ht = t.crossJoin(F.broadcast(total)).agg((-F.sum(F.col("nt") / F.col("total") * F.ln(F.col("nt") / F.col("total")))).alias("ht"))
    return mutual.crossJoin(hc).crossJoin(ht).select(F.when(F.col("hc") + F.col("ht") > 0, 2 * F.col("mi") / (F.col("hc") + F.col("ht"))).otherwise(F.lit(1.0)).alias("nmi"))


def label_agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Share of equal labels, and the Rand index from pair counts of the contingency table."""
    both = a.select("item_id", F.col("cluster_id").alias("ca")).join(b.select("item_id", F.col("cluster_id").alias("cb")), "item_id")
    cells = both.groupBy("ca", "cb").agg(F.count(F.lit(1)).alias("n"))
    pairs = lambda x: F.sum(F.col(x) * (F.col(x) - 1) / 2)
    cell = cells.agg(pairs("n").alias("pc"), F.sum("n").alias("total"), F.sum(F.when(F.col("ca") == F.col("cb"), F.col("n")).otherwise(0)).alias("same"))
    ra = cells.groupBy("ca").agg(F.sum("n").alias("n")).agg(pairs("n").alias("pa"))
    rb = cells.groupBy("cb").agg(F.sum("n").alias("n")).agg(pairs("n").alias("pb"))
    every = F.col("total") * (F.col("total") - 1) / 2
    return cell.crossJoin(ra).crossJoin(rb).select((F.col("same") / F.col("total")).alias("same_label"), F.when(every > 0, (every + 2 * F.col("pc") - F.col("pa") - F.col("pb")) / every).otherwise(F.lit(1.0)).alias("rand_index"))


def shortlist_recall(best: DataFrame, pairs: DataFrame) -> DataFrame:
    """Share of items whose best cluster of a full search is in their shortlist, and candidates beyond it."""
    hit = best.select("item_id", "cluster_id").join(pairs.select("item_id", "cluster_id", F.lit(1).alias("hit")).distinct(), ["item_id", "cluster_id"], "left")
    found = hit.agg(F.avg(F.coalesce("hit", F.lit(0)).cast("double")).alias("recall"), F.count_if(F.col("hit").isNull()).alias("misses"), F.count(F.lit(1)).alias("items"), F.count("hit").alias("hits"))
    total = pairs.select("item_id", "cluster_id").distinct().agg(F.count(F.lit(1)).alias("candidates"))
    return found.crossJoin(total).select("items", "misses", "recall", (F.col("candidates") - F.col("hits")).alias("false_candidates"))


def speedup(a: DataFrame, b: DataFrame) -> DataFrame:
    """Ratios of two traces: total seconds, seconds per pass, comparisons."""
    one = lambda t, x: t.agg(F.sum("seconds").alias(f"s{x}"), F.avg("seconds").alias(f"p{x}"), F.sum("comparisons").alias(f"c{x}"))
    return one(a, "a").crossJoin(one(b, "b")).select((F.col("sa") / F.col("sb")).alias("total_ratio"), (F.col("pa") / F.col("pb")).alias("pass_ratio"), (F.col("ca") / F.col("cb")).alias("comparison_ratio"))
