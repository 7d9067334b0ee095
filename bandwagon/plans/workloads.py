"""The experiment workloads on the given tables, at sizes that follow the tables.

The ratio of items to clusters follows the original: 4.5 at the first workload, 2.25 with twice the clusters, 12.5 and 6.25
with more items: one for each order, or one for each order line (four times as many).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandwagon.operators import centroids, items, metrics, planted
from bandwagon.plans.clustering import ExhaustiveClustering, ShortlistClustering
from bandwagon.plans.problem import Categorical, CentroidProblem
from bandwagon.sources.tables import co_located, forget, lies_by, table, written

#: number: (table whose rows are the items, items per cluster, attributes)
PLANTED = {1: ("orders", 4.5, 100), 2: ("orders", 2.25, 100), 3: ("lineitem", 12.5, 100), 4: ("orders", 4.5, 200), 5: ("orders", 4.5, 400), 6: ("lineitem", 6.25, 100)}
SETTINGS = ((1, 1), (20, 2), (20, 5), (50, 5))
#: The original's cap on passes; runs end earlier when no item moves.
PASSES = 10


def workload_ids(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """id: one for each row of a table."""
    rows = table(spark, sf_dir, name)
    keys = {"customer": "c_custkey", "orders": "o_orderkey"}
    return rows.select((F.col(keys[name]) if name in keys else items.line_id()).alias("id")).distinct()


def planted_workload(spark: SparkSession, sf_dir: str, number: int, one_in: int = 1, packed: bool = False) -> tuple[DataFrame, int]:
    """Items and the number of clusters. one_in: of so many ids one is an item; all by default. packed: as bytes, for compare."""
    name, per_cluster, m = PLANTED[number]
    ids = workload_ids(spark, sf_dir, name)
    ids = ids.where(F.pmod(F.xxhash64("id"), F.lit(one_in)) == 0) if one_in > 1 else ids
    ids = written(ids, "ids")
    k = max(2, round(ids.count() / per_cluster))
    return _made(ids, m, k, packed), k


def _made(ids: DataFrame, m: int, k: int, packed: bool = False) -> DataFrame:
    """Items in the shared folder, by item_id, each bucket made by a task; numbers as differences, a third of their room, or as packed bytes."""
    parts = int(ids.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = planted.planted(ids.repartition(parts, "id"), "id", m, k, packed=packed)
    if packed:
        return co_located(rows, "item_id", "planted", **{"compression": "zstd", "parquet.enable.dictionary": "false"})
    return co_located(rows, "item_id", "planted", **{"parquet.writer.version": "PARQUET_2_0", "parquet.enable.dictionary": "false"})


def compare(spark: SparkSession, rows: DataFrame, k: int, settings: tuple = SETTINGS, problem: CentroidProblem | None = None, max_iter: int = 10, baseline: bool = True, seeds: Callable[[DataFrame, int], DataFrame] = centroids.seed_random) -> DataFrame:
    """One row a run: iterations, seconds, comparisons, moves of the first and last pass, shortlists, cost and purity.

    All runs start from the same seed modes and read the same items; seed pass and first modes, the same for all, are made once and count in
    the seconds of each.  What a run has written goes when it is measured.
    """
    problem = problem or Categorical()
    rows = rows if lies_by(rows, "item_id") else co_located(rows, "item_id", "items")
    plain = ExhaustiveClustering(k, max_iter=max_iter, problem=problem)
    modes = plain.saved(seeds(rows, k))
    start = replace(plain, modes_0=modes).started(rows)
    runs = [replace(plain, modes_0=modes, start_0=start)] if baseline else []
    runs += [ShortlistClustering(k, modes_0=modes, start_0=start, max_iter=max_iter, problem=problem, bands=b, rows=r, name=f"shortlist {b}x{r}") for b, r in settings]
    out = []
    for run in runs:
        model = run.fit(rows)
        passes = model.trace[1:]
        purity = metrics.purity(model.labels, rows).first().purity
        model.forget()
        out.append((run.name, len(passes), model.seconds(), sum(t[2] for t in passes), sum(t[4] for t in passes), passes[0][3], passes[-1][3], passes[0][5], passes[-1][5], passes[-1][6], purity))
    start.forget()
    return spark.createDataFrame(out, "run string, iterations int, total_seconds double, pass_seconds double, comparisons long, first_moves long, last_moves long, first_shortlist double, last_shortlist double, cost double, purity double")


def planted_comparison(spark: SparkSession, sf_dir: str, number: int, one_in: int = 1, settings: tuple = SETTINGS, max_iter: int = PASSES) -> DataFrame:
    rows, k = planted_workload(spark, sf_dir, number, one_in, packed=True)
    return compare(spark, rows, k, settings, max_iter=max_iter, seeds=centroids.seed_by_ids).withColumn("workload", F.lit(number))


#: What grows, and the (table, items per cluster, attributes) of each step; all steps of one kind share what stays.
GROWTH = {
    "items": (("customer", 4.5, 100), ("orders", 4.5, 100), ("lineitem", 4.5, 100)),
    "clusters": (("orders", 9.0, 100), ("orders", 4.5, 100), ("orders", 2.25, 100)),
    "attributes": (("orders", 4.5, 100), ("orders", 4.5, 200), ("orders", 4.5, 400)),
}


def scaling(spark: SparkSession, sf_dir: str, settings: tuple = ((20, 5),), max_iter: int = 2) -> DataFrame:
    """Comparisons, shortlists and seconds as items, clusters or attributes grow, for the baseline and the settings, over two passes."""
    out, known = None, {}
    for grows, steps in GROWTH.items():
        for name, per_cluster, m in steps:
            if (name, per_cluster, m) not in known:
                ids = written(workload_ids(spark, sf_dir, name), "ids")
                n = ids.count()
                k = max(2, round(n / per_cluster))
                rows = _made(ids, m, k, packed=True)
                runs = compare(spark, rows, k, settings, max_iter=max_iter, seeds=centroids.seed_by_ids)
                forget(ids, rows)
                spark._jvm.System.gc()  # shuffle files of a step go before the next one
                known[name, per_cluster, m] = runs.withColumns({"items": F.lit(n), "clusters": F.lit(k), "attributes": F.lit(m)})
            part = known[name, per_cluster, m].withColumn("grows", F.lit(grows))
            out = part if out is None else out.unionByName(part)
    return out


def growth(scaled: DataFrame) -> DataFrame:
    """grows, run, power: by which power of what grows the comparisons do, from the first step to the last."""
    size = F.when(F.col("grows") == "items", F.col("items")).when(F.col("grows") == "clusters", F.col("clusters")).otherwise(F.col("attributes"))
    work = F.col("comparisons") * F.col("attributes") / F.col("iterations")
    per = scaled.withColumns({"size": size, "work": work}).groupBy("grows", "run").agg(F.min_by("work", "size").alias("w0"), F.max_by("work", "size").alias("w1"), F.min("size").alias("s0"), F.max("size").alias("s1"))
    return per.select("grows", "run", F.round(F.ln(F.col("w1") / F.col("w0")) / F.ln(F.col("s1") / F.col("s0")), 3).alias("power"))
