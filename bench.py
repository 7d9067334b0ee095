"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The value is the sum of the queries' seconds.  The planted runs compare both forms of the exhaustive baseline with the
shortlist settings, from the same seeds and all of them whole; their passes, comparisons, shortlists, moves, cost and purity
are under "runs", and "ratios" has the mean seconds of a shortlist pass over those of a baseline's pass.  The passes of the dense
baseline all take the same time, so it has one beside its seed pass; the other runs go on until no item moves, ten passes at
most.  Two small loops before all queries, which aren't counted, compile the code.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [str(ROOT), os.environ.get("PYTHONPATH", "")]))

from pyspark.sql import SparkSession  # noqa: E402

from bandwagon import catalog  # noqa: E402
from bandwagon.operators import centroids, metrics, planted  # noqa: E402
from bandwagon.plans import workloads  # noqa: E402
from bandwagon.plans.clustering import ExhaustiveClustering, ShortlistClustering  # noqa: E402
from bandwagon.plans.problem import Categorical  # noqa: E402
from bandwagon.sources.tables import written  # noqa: E402

HEADLINE = ("shortlist_cluster_t3", "exhaustive_cluster_t3", "shortlist_20x5", "exhaustive_postings", "bucket_index", "minhash_signature", "star_items", "vocabulary_topic_07", "near_copies", "benchmark_leak", "join_as_of", "agg_basic")
#: Of so many orders one is an item of the planted runs: 50,000 of 150,000 at sf0.1.
ONE_IN = int(os.environ.get("BENCH_ONE_IN", "3"))


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    small = planted.planted_items(spark, 3000, 100, 600)
    for s in (ShortlistClustering(600, bands=20, rows=2, max_iter=3), ExhaustiveClustering(600, max_iter=3)):
        s.fit(small)
    queries = catalog.queries()
    took: dict[str, float] = {}
    for name in HEADLINE:
        t = time.perf_counter()
        queries[name](spark, sf).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - t, 3)

    # planted items over a third of the orders, 100 attributes, 4.5 items a cluster; the workload queries take all orders
    runs = []
    items, k = workloads.planted_workload(spark, sf, 1, ONE_IN)
    n = items.count()
    modes = written(centroids.seed_random(items, k), "modes")
    same = {"modes_0": modes}
    settings = [ShortlistClustering(k, **same, bands=b, rows=r, name=f"shortlist {b}x{r}") for b, r in ((20, 5), (20, 2), (50, 5), (1, 1))]
    settings += [ExhaustiveClustering(k, **same, name="exhaustive by value"), ExhaustiveClustering(k, **same, max_iter=1, problem=Categorical(form="dense"), name="exhaustive dense")]
    for s in settings:
        t = time.perf_counter()
        model = s.fit(items)
        took[f"planted {s.name}"] = round(time.perf_counter() - t, 3)
        passes = model.trace[1:]
        runs.append({
            "run": s.name, "items": n, "clusters": k, "attributes": 100, "passes": len(passes), "pass_seconds": [round(p[2], 2) for p in passes], "seed_seconds": round(model.trace[0][2], 2), "comparisons": sum(p[4] for p in passes),
            "shortlist": [round(p[5], 2) for p in passes], "moves": [p[3] for p in passes], "cost": passes[-1][6], "purity": round(metrics.purity(model.labels, items).first().purity, 4),
        })
    mean = {r["run"]: sum(r["pass_seconds"]) / r["passes"] for r in runs}
    ratios = {f"{a} / {b}": round(mean[a] / mean[b], 3) for a in mean if a.startswith("shortlist") for b in mean if b.startswith("exhaustive")}
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": Path(sf).name.removeprefix("sf"), "runs": runs, "ratios": ratios}))


if __name__ == "__main__":
    main()
