"""Steps of the workloads' loops that send bytes or hold modes, against the plain plans."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from bandwagon.functions import hashing as H
from bandwagon.operators import assign, centroids, index, planted
from bandwagon.plans import clustering, workloads
from bandwagon.plans.clustering import ExhaustiveClustering, ShortlistClustering
from bandwagon.plans.problem import Categorical
from bandwagon.sources.tables import co_located, written


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("how", [{"m": 30, "k": 60}, {"m": 5, "k": 3, "domain": 20, "seed": 7, "low": 0.1, "high": 0.95}])
def test_items_by_kernel_are_those_of_the_plan(spark, how):
    """scaling."""
    ids = spark.range(-40, 400)
    assert rows(planted.planted(ids, "id", **how)) == rows(planted.planted_expression(ids, "id", **how))


def test_items_are_made_by_all_tasks(spark, sf):
    """growth_rates. Few ids lie in one file, which one task has read."""
    ids = written(workloads.workload_ids(spark, sf, "orders").coalesce(1), "ids")
    made = workloads._made(ids, 20, 30)
    assert len(made.inputFiles()) == int(spark.conf.get("spark.sql.shuffle.partitions"))
    assert rows(made) == rows(planted.planted_expression(ids, "id", 20, 30))


def test_only_keys_that_meet_are_kept_without_a_copy_of_the_items(spark):
    """workload_3."""
    items = co_located(planted.planted_items(spark, 300, 12, 40, 60), "item_id", "items")
    signed = Categorical().signatures(items.select("item_id", "tokens"), 20, 1)
    keys = co_located(signed.select("item_id", index.band_keys(F.col("signature"), 10, 2).alias("keys")), "item_id", "keys")
    plain = {r.item_id: sorted(r["keys"]) for r in index.keys_met(keys).collect()}
    met = index.keys_met_packed(keys, 3000)
    assert {r.item_id: sorted(r["keys"]) for r in met.collect()} == plain
    assert index.keys_met_packed(keys, index.PACKED_DIGESTS + 1) is None
    labels = co_located(items.select("item_id", (F.col("item_id") % 7).cast("int").alias("cluster_id")), "item_id", "labels")
    buckets = {r.key: sorted(r.clusters) for r in index.open_buckets(keys, labels).collect()}
    assert buckets
    assert {r.key: sorted(r.clusters) for r in index.open_buckets_packed(keys, labels).collect()} == buckets
    alone = co_located(spark.createDataFrame([(1, [5]), (2, None), (3, [-9 << 40])], "item_id long, keys array<long>"), "item_id", "alone")
    assert index.keys_met_packed(alone, 2).collect() == []
    assert index.open_buckets_packed(alone, labels).collect() == []


def test_minima_of_equal_widths(spark):
    """workload_5. The same minima as for items of any width, at the edges of the prime too."""
    draw = np.random.default_rng(2)
    bases = np.concatenate([[H.PRIME - 1, 0, 1, H.PRIME - 1], draw.integers(0, H.PRIME, 396)])
    family = H.AffineFamily(40)
    starts = np.arange(100) * 4
    wanted = np.stack([np.minimum.reduceat((a * bases + b) % H.PRIME, starts) for a, b in family.parameters()], 1)
    assert (H.affine_minima(bases, starts, family) == wanted).all()


def test_held_modes_are_the_written_ones(spark):
    """workload_4. Runs with modes on the driver and with written ones have the same passes; what doesn't fit 32 bits isn't held."""
    items = co_located(planted.planted_items(spark, 400, 12, 60, 80), "item_id", "items")
    modes = written(centroids.seed_random(items, 60), "modes", observe=assign.mode_size(True))
    for run in (ExhaustiveClustering(60, modes_0=modes, max_iter=4), ShortlistClustering(60, modes_0=modes, bands=8, rows=1, max_iter=4)):
        held = run.fit(items)
        with pytest.MonkeyPatch.context() as m:
            m.setattr(type(run), "_holds", lambda self: False)
            m.setattr(index, "PACKED_KEYS", -1)
            plain = run.fit(items)
        assert [t[3:] for t in held.trace] == [t[3:] for t in plain.trace]
        assert rows(held.labels) == rows(plain.labels)
        assert rows(held.modes) == rows(plain.modes)
    kept = assign.HeldModes.of(modes)
    wide = modes.where("cluster_id < 3").withColumn("mode", F.transform("mode", lambda x: x + (1 << 32)))
    assert kept.renewed(wide) is None
    assert kept.renewed(modes.where("cluster_id < 0")).codes.tolist() == kept.codes.tolist()
    assert assign.HeldModes.of(wide) is None


def test_runs_share_one_seed_pass(spark, monkeypatch):
    """F16: workload_6. One full search for the seeds of all runs, with the results of runs on their own; its seconds count in each."""
    items = co_located(planted.planted_items(spark, 300, 8, 30, 20), "item_id", "items")
    assert rows(centroids.seed_by_ids(items, 30)) == rows(centroids.seed_random(items, 30))
    calls = []
    full = Categorical.full_search
    monkeypatch.setattr(Categorical, "full_search", lambda self, rows, modes, labels: calls.append(labels is None) or full(self, rows, modes, labels))
    out = {r.run: r for r in workloads.compare(spark, items, 30, ((8, 1), (4, 2)), max_iter=3, seeds=centroids.seed_by_ids).collect()}
    assert sum(calls) == 1
    modes = written(centroids.seed_random(items, 30), "modes")
    for run in (ExhaustiveClustering(30, modes_0=modes, max_iter=3), ShortlistClustering(30, modes_0=modes, max_iter=3, bands=8, rows=1, name="shortlist 8x1")):
        alone, row = run.fit(items), out[run.name]
        assert (row.cost, row.last_moves, row.comparisons) == (alone.trace[-1][6], alone.trace[-1][3], sum(t[4] for t in alone.trace[1:]))
        assert row.total_seconds > row.pass_seconds > 0
    assert clustering.Start.__doc__
