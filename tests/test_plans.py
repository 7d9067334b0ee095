"""What the plans must and must not contain."""

from __future__ import annotations

import os
from types import SimpleNamespace

import pytest
from pyspark.sql import functions as F

from bandwagon.functions import hashing as H
from bandwagon.operators import assign, centroids, index, joins, planted
from bandwagon.plans import workloads
from bandwagon.plans.clustering import ShortlistClustering
from bandwagon.plans.problem import Categorical
from bandwagon.sources import tables
from bandwagon.sources.tables import co_located, table, written


def plan(df):
    return df._jdf.queryExecution().toString()


def test_shortlist_pass_has_no_cross_join(spark):
    items = written(planted.planted_items(spark, 200, 10, 20, 50), "items")
    modes = written(centroids.seed_random(items, 20), "modes")
    labels = written(assign.assign_exhaustive(items, modes), "labels")
    rows = written(index.band_rows(items, H.AffineFamily(10), 10, 1), "rows")
    text = plan(assign.assign_pairs(items, index.shortlist_pairs(rows, index.label_index(rows, labels)), labels, modes))
    assert "CartesianProduct" not in text
    assert "BroadcastNestedLoopJoin" not in text
    assert "BroadcastHashJoin" in text


def exchanges(text: str) -> list[list[str]]:
    """For each exchange of a physical plan, the lines of its subtree."""
    lines = text.split("== Physical Plan ==")[1].splitlines()
    depth = [len(x) - len(x.lstrip(" :+-")) for x in lines]
    return [[x for x, d in zip(lines[k + 1 :], depth[k + 1 :], strict=True) if d > depth[k]][: next((j for j, d in enumerate(depth[k + 1 :]) if d <= depth[k]), len(lines))] for k, x in enumerate(lines) if "Exchange " in x]


@pytest.fixture
def large(spark):
    """Plans as for large inputs: nothing is broadcast but what the code itself marks."""
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_tokens_never_move_in_a_shortlist_pass(spark, large):
    """Neither the search, nor the index, nor the counters of a pass shuffle what holds tokens; votes leave as single cells."""
    raw = written(planted.planted_items(spark, 400, 10, 40, 50), "items")
    signed = written(Categorical().signatures(raw.select("item_id", "tokens"), 20, 1), "signed")
    items = co_located(raw.select("item_id", "tokens").join(index.shared_keys(signed, 10, 2), "item_id", "left"), "item_id", "items")
    modes = written(centroids.seed_random(raw, 40), "modes")
    labels = co_located(assign.assign_exhaustive(items, modes), "item_id", "labels")
    open_ = index.open_buckets(items, labels)
    assert all("tokens" not in line for part in exchanges(plan(open_)) for line in part)
    open_ = written(open_, "open")
    narrow = assign.assign_listed(items, open_, labels, modes)
    assert "Exchange" not in plan(narrow).split("== Physical Plan ==")[1]
    wide = plan(assign.assign_lists(items, index.lists_of(items, open_), labels, modes))
    assert "Exchange" in wide  # of the modes and the open buckets
    assert all("tokens" not in line for part in exchanges(wide) for line in part)
    assert sorted(map(tuple, narrow.collect())) == sorted(map(tuple, assign.assign_lists(items, index.lists_of(items, open_), labels, modes).collect()))
    for part in exchanges(plan(centroids.votes(items, labels))):
        assert any("Generate posexplode" in line for line in part)


def test_no_files_and_tables_are_left_by_a_loop(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(tables, "shared_dir", lambda spark: str(tmp_path))
    model = ShortlistClustering(30, bands=8, rows=1, max_iter=4).fit(planted.planted_items(spark, 300, 8, 30, 20))
    assert sorted(x.rsplit("-", 1)[0] for x in os.listdir(tmp_path)) == ["items", "labels", "modes", "signatures"]
    assert not any(x.name.startswith(("items_", "labels_")) for x in spark.catalog.listTables())
    assert model.labels.count() == 300
    tables.forget(model.modes)
    assert not any(x.startswith("modes") for x in os.listdir(tmp_path))


def test_a_cluster_must_name_its_shared_folder(spark):
    for master, fine in (("yarn", False), ("spark://host:7077", False), ("local-cluster[2,1,1024]", False), ("local[4]", True), ("local", True)):
        fake = SimpleNamespace(conf=SimpleNamespace(get=lambda *a: None), sparkContext=SimpleNamespace(master=master, getCheckpointDir=lambda: None, setCheckpointDir=lambda x: None))
        if fine:
            assert tables.shared_dir(fake)
        else:
            with pytest.raises(ValueError, match="checkpoint"):
                tables.shared_dir(fake)


def test_filters_and_columns_reach_the_scan(spark, sf):
    text = plan(table(spark, sf, "part").where("p_size > 40").select("p_partkey"))
    assert "PushedFilters: [IsNotNull(p_size), GreaterThan(p_size,40)]" in text
    assert "ReadSchema: struct<p_partkey:bigint,p_size:int>" in text


def test_full_search_needs_no_shuffle(spark):
    items = written(planted.planted_items(spark, 200, 10, 20, 50), "items")
    modes = written(centroids.seed_random(items, 20), "modes")
    assert "Exchange" not in plan(assign.assign_exhaustive(items, modes)).split("== Physical Plan ==")[1]


def test_bucketed_join_needs_no_shuffle(spark, sf):
    from bandwagon.catalog.relational import R

    text = plan(R.queries["join_bucketed"](spark, sf)).split("== Physical Plan ==")[1]
    assert "Exchange" not in text


def test_as_of_against_a_loop(spark):
    left = spark.createDataFrame([(1, "a", 5), (2, "a", 10), (3, "b", 1), (4, "a", 1)], "i int, k string, t int")
    right = spark.createDataFrame([("a", 4, 40), ("a", 9, None), ("b", 2, 20)], "k string, at int, v int")
    got = {r.i: r.v for r in joins.as_of(left, right, "k", "t", "at", ["v"]).collect()}
    assert got == {1: 40, 2: None, 3: None, 4: None}


def test_range_join_against_a_cross_join(spark):
    p = spark.range(50).select((F.col("id") * 0.7).alias("x"))
    r = spark.createDataFrame([(1, 0.0, 3.5), (2, 3.0, 20.0), (3, 34.0, 35.0)], "i int, low double, high double")
    plain = p.crossJoin(r).where("x >= low and x < high").select("x", "i")
    assert sorted(map(tuple, joins.range_join(p, r, "x", "low", "high", 5.0).select("x", "i").collect())) == sorted(map(tuple, plain.collect()))


def test_workloads_have_all_orders_and_all_lines(spark, sf):
    rows, k = workloads.planted_workload(spark, sf, 1)
    n = table(spark, sf, "orders").count()
    assert (rows.count(), k) == (n, round(n / 4.5))
    assert workloads.planted_workload(spark, sf, 3)[0].count() == table(spark, sf, "lineitem").count()
    run = workloads.planted_comparison(spark, sf, 1, settings=()).first()
    assert run.last_moves == 0 or run.iterations == workloads.PASSES
