"""Kernels and files of the workloads."""

from __future__ import annotations

import os

import numpy as np
import pytest
from pyspark.sql import functions as F

from bandwagon.operators import assign, centroids, planted
from bandwagon.plans import workloads
from bandwagon.plans.clustering import ShortlistClustering
from bandwagon.sources import tables
from bandwagon.sources.tables import co_located, written


@pytest.mark.parametrize("scale", [1, 1 << 40])
def test_packed_modes_are_the_modes(spark, scale):
    """Ties, nulls, negative and wide values, one large cluster, and more attributes than a block."""
    draw = np.random.default_rng(3)
    rows = [(i, [None if draw.random() < 0.2 else int(draw.integers(-2, 3)) * scale for _ in range(27)]) for i in range(400)]
    items = co_located(spark.createDataFrame(rows, "item_id long, tokens array<long>"), "item_id", "items")
    labels = co_located(items.select("item_id", F.when(F.col("item_id") < 150, 7).otherwise(F.col("item_id") % 60).cast("int").alias("cluster_id")), "item_id", "labels")
    assert sorted(map(tuple, centroids.packed_modes(items, labels).collect())) == sorted(map(tuple, centroids.modes(items, labels).collect()))
    assert centroids.packs(items, 400, 60)
    assert not centroids.packs(items, 400, 6)  # large clusters: votes collapse
    assert not centroids.packs(items, 1 << 30, 1 << 29)  # too many cells


@pytest.mark.parametrize("domain", [3, 20, 4000])
def test_search_by_few_matches(spark, domain, monkeypatch):
    """By matching pairs, by a dense count and by a cross join; with labels, and items that match nothing."""
    items = written(planted.planted_items(spark, 300, 12, 80, domain).unionByName(spark.createDataFrame([(1000, [-1] * 12, "x")], "item_id long, tokens array<long>, truth string")), "items")
    modes = written(centroids.seed_random(items.where("item_id < 1000"), 64).withColumn("cluster_id", F.col("cluster_id") * 3 + 5), "modes")
    labels = written(items.select("item_id", (F.col("item_id") % 64 * 3 + 5).cast("int").alias("cluster_id")), "labels")
    monkeypatch.setattr(assign, "MANY_MODES", 0)
    for own in (None, labels):
        plain = sorted(map(tuple, assign.assign_cross(items, modes, own).collect()))
        assert sorted(map(tuple, assign.assign_exhaustive(items, modes, own).collect())) == plain
    alone = assign._by_value(np.arange(64))
    assert [x.tolist() for x in assign._few_matches(np.array([[1, 2], [70, 70]]), [alone, alone], 64, np.array([2, 5]))] == [[2, 5], [1, 0]]


def test_modes_of_small_numbers_take_half_the_room(spark, monkeypatch):
    items = written(planted.planted_items(spark, 200, 10, 20, 50), "items")
    modes = written(centroids.seed_random(items, 40), "modes")
    plain = sorted(map(tuple, assign.assign_exhaustive(items, modes).collect()))
    monkeypatch.setattr(assign, "BROADCAST_BYTES", 40 * 10 * 4)
    assert assign._shared_modes(modes).value[1].dtype == np.int32
    assert sorted(map(tuple, assign.assign_exhaustive(items, modes).collect())) == plain
    assert assign._shared_modes(modes.withColumn("mode", F.transform("mode", lambda x: x + (1 << 32)))) is None
    assert assign._shared_modes(modes.withColumn("mode", F.concat(F.slice("mode", 1, 9), F.array(F.lit(None).cast("long"))))) is None  # nulls match nulls, which 32 bits don't tell
    monkeypatch.setattr(assign, "BROADCAST_BYTES", 40 * 10 * 4 - 1)
    assert assign._shared_modes(modes) is None


def test_runs_of_a_comparison_leave_no_files(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(tables, "shared_dir", lambda spark: str(tmp_path))
    items = planted.planted_items(spark, 300, 8, 30, 20)
    out = workloads.compare(spark, items, 30, ((8, 1), (4, 2)), max_iter=3)
    assert sorted(x.rsplit("-", 1)[0] for x in os.listdir(tmp_path)) == ["items", "modes"]
    alone = ShortlistClustering(30, bands=8, rows=1, max_iter=3, modes_0=centroids.seed_random(written(items, "again"), 30)).fit(items)
    assert out.where("run = 'shortlist 8x1'").first().cost == alone.trace[-1][6]
    assert alone.band_rows.count() == 300 * 8
