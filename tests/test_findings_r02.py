"""Inputs on which queries were found to fail or to differ from their SQL."""

from __future__ import annotations

import duckdb
import pytest
from pyspark.sql import functions as F

from bandwagon import catalog
from bandwagon.sources.tables import TABLES, table

QUERIES, SQL = catalog.queries(), catalog.oracle_sql()


@pytest.fixture
def changed(spark, sf, tmp_path):
    """A copy of the tables in which some are replaced."""

    def make(**frames) -> str:
        for t in TABLES:
            frames.get(t, table(spark, sf, t)).write.parquet(f"{tmp_path}/{t}.parquet")
        return str(tmp_path)

    return make


def expected(d: str, name: str) -> list[tuple]:
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{d}/{t}.parquet/*.parquet')")
    return sorted(con.execute(SQL[name]).fetchall())


def test_join_lateral_orders_after_a_shuffle(spark, changed):
    """Prices rise and fall within a customer, so that neither the first nor the last row that arrives is right."""
    o = spark.range(0, 20_000, 1, 8).select(F.col("id").alias("o_orderkey"), (F.col("id") % 500).alias("o_custkey"), F.pmod(F.col("id") * 7919, F.lit(5003)).cast("double").alias("o_totalprice"))
    d = changed(orders=o)
    limit = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        out = QUERIES["join_lateral"](spark, d)
        got = sorted((r.c_custkey, r.o_orderkey) for r in out.collect())
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", limit)
    assert got == expected(d, "join_lateral")
    assert "row_number() windowspecdefinition" not in out._jdf.queryExecution().executedPlan().toString()  # had no order of its own, so rows came as shuffled


def test_dense_presence_without_a_vocabulary(spark, sf, changed):
    """One topic only: no word tells topics apart."""
    d = changed(documents=table(spark, sf, "documents").withColumns({"lang": F.lit("en"), "source": F.lit("src0")}))
    assert QUERIES["dense_presence_items"](spark, d).collect() == [] == expected(d, "dense_presence_items")


def test_moves_per_pass_after_a_pass_without_moves(spark, sf, changed):
    """Equal parts: the first pass moves none, and the second is a row all the same."""
    d = changed(part=table(spark, sf, "part").withColumns({"p_type": F.lit("x"), "p_size": F.lit(1), "p_name": F.lit("n"), "p_retailprice": F.lit(900.0)}))
    got = sorted((r.iteration, r.moves, r.cost, r.comparisons, r.avg_shortlist) for r in QUERIES["moves_per_pass"](spark, d).collect())
    assert len(got) == 2 and got == expected(d, "moves_per_pass")


def physical(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name", ["bucket_index", "salted_bucket_index", "shortlist_recompute", "bucket_stats"])
def test_buckets_are_not_broadcast(spark, sf, name):
    """Neither the rows of all bands nor the labels of all items go through the driver, however small they look."""
    assert "BroadcastHashJoin" not in physical(QUERIES[name](spark, sf))


def test_broadcast_join_of_many_keys(spark, sf, monkeypatch):
    from bandwagon.operators import joins

    assert "BroadcastHashJoin" in physical(QUERIES["join_broadcast"](spark, sf))
    monkeypatch.setattr(joins, "BROADCAST_BYTES", 1000)
    out = QUERIES["join_broadcast"](spark, sf)
    assert "BroadcastHashJoin" not in physical(out)
    assert out.count() == QUERIES["join_sort_merge"](spark, sf).count()


def test_immediate_beyond_twenty_thousand_items(spark):
    """More items than the rule took before, in many Arrow batches; items of one bucket follow each other."""
    from bandwagon.plans.clustering import ShortlistClustering

    rows = spark.range(20_003).select(F.col("id").alias("item_id"), F.array((F.col("id") % 5).cast("string"), F.concat(F.lit("b"), (F.col("id") % 3).cast("string"))).alias("tokens"))
    key, runs = "spark.sql.execution.arrow.maxRecordsPerBatch", []
    old = spark.conf.get(key)
    try:
        for size in (old, "777"):
            spark.conf.set(key, size)
            labels = ShortlistClustering(6, bands=3, rows=1, max_iter=1, refresh="immediate").fit(rows).labels
            runs.append(sorted((r.item_id, r.cluster_id, r.distance) for r in labels.collect()))
    finally:
        spark.conf.set(key, old)
    assert runs[0] == runs[1] and [r[0] for r in runs[0]] == list(range(20_003))


def test_candidate_pairs_leave_copies_to_the_members(spark, sf, changed):
    """Each part four times: as many pairs as before, and each copy is a member of its class."""
    part = table(spark, sf, "part")
    top = part.agg(F.max("p_partkey")).first()[0] + 1
    d = changed(part=part.crossJoin(spark.range(4)).withColumn("p_partkey", F.col("p_partkey") + F.col("id") * top).drop("id"))
    for name, columns in (("candidate_pairs", ("left_id", "right_id")), ("candidate_pair_members", ("item_id", "representative"))):
        assert sorted(map(tuple, QUERIES[name](spark, d).select(*columns).collect())) == expected(d, name)
    assert QUERIES["candidate_pairs"](spark, d).count() == QUERIES["candidate_pairs"](spark, sf).count()


@pytest.mark.parametrize("name", ["band_threshold", "choose_bands", "min_similarity_sets", "miss_bounds", "probability_tables", "source_planted"])
def test_made_up_rows_are_read_now(spark, sf, name):
    assert "Scan parquet" in QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()


def test_source_planted_has_all_customers(spark, sf):
    assert {r.item_id for r in QUERIES["source_planted"](spark, sf).collect()} == {r.c_custkey for r in table(spark, sf, "customer").collect()}


def test_presence_search_makes_no_pairs(spark, sf):
    """One narrow kernel with the results of the join, with and without labels, also over several blocks of modes."""
    from bandwagon.catalog.method import baskets
    from bandwagon.operators import assign
    from bandwagon.plans.problem import Presence

    assert "Join" not in physical(QUERIES["presence_assign"](spark, sf))
    items = baskets(spark, sf).select("item_id", "tokens").unionByName(spark.createDataFrame([(10**6, []), (10**6 + 1, ["unknown"])], "item_id long, tokens array<string>"))
    modes = items.where("item_id % 7 = 1").select(F.col("item_id").cast("int").alias("cluster_id"), F.col("tokens").alias("mode"))
    labels = items.select("item_id", (8 + 7 * (F.col("item_id") % 2)).cast("int").alias("cluster_id")).join(modes.select("cluster_id"), "cluster_id")
    rest = items.join(labels, "item_id", "left_anti").select(F.lit(modes.agg(F.max("cluster_id")).first()[0]).cast("int").alias("cluster_id"), "item_id")
    labels = labels.select("cluster_id", "item_id").unionByName(rest)
    for old in (None, labels):
        want = sorted(map(tuple, Presence(form="postings").full_search(items, modes, old).collect()))
        cells = assign.CELLS
        for assign.CELLS in (cells, 3000):
            assert sorted(map(tuple, Presence().full_search(items, modes, old).collect())) == want
        assign.CELLS = cells


def test_jaccard_pairs_are_no_postings(spark, sf, monkeypatch):
    """Compared in a kernel, with the results of the join."""
    from bandwagon.operators import assign

    out = QUERIES["jaccard_pairs_brute"](spark, sf)
    got = sorted(map(tuple, out.collect()))
    assert "PythonMapInArrow" in physical(out) or "MapInArrow" in physical(out)
    monkeypatch.setattr(assign, "BROADCAST_BYTES", 100)
    assert got == sorted(map(tuple, QUERIES["jaccard_pairs_brute"](spark, sf).collect()))


def test_bucket_state_keeps_the_order_of_items_over_parts(spark, changed, monkeypatch):
    """Events laid in no order, handed to a bucket in parts of a few rows: these were sorted each by itself."""
    from bandwagon.catalog import streams
    from bandwagon.sources.tables import scratch

    def shuffled(spark, d, parts=1):
        events = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
        path = scratch(spark, "events")
        events.coalesce(1).sortWithinPartitions(F.xxhash64("event_id")).write.parquet(path)
        return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)

    d = changed()
    monkeypatch.setattr(streams, "event_stream", shuffled)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    old = spark.conf.get(key)
    spark.conf.set(key, "20")
    try:
        got = sorted((r.item_id, r.band, r.bucket, list(r.clusters)) for r in QUERIES["stream_bucket_state"](spark, d).collect())
    finally:
        spark.conf.set(key, old)
    assert got == [(*row[:3], list(row[3])) for row in expected(d, "stream_bucket_state")]
