"""Queries take whole tables."""

from __future__ import annotations

from itertools import combinations

from bandwagon import catalog
from bandwagon.catalog.method import baskets
from bandwagon.plans import workloads
from bandwagon.sources.tables import table

QUERIES = catalog.queries()


def test_planted_items_are_all_orders(spark, sf):
    ids = {r.o_orderkey for r in table(spark, sf, "orders").collect()}
    for name in ("planted_items", "planted_shortlist_20x2", "planted_exhaustive"):
        assert {r.item_id for r in QUERIES[name](spark, sf).collect()} == ids


def test_jaccard_pairs_of_all_customers(spark, sf):
    sets = {r.item_id: set(r.tokens) for r in baskets(spark, sf).collect()}
    near = {(a, b) for a, b in combinations(sorted(sets), 2) if sets[a] and sets[b] and 10 * len(sets[a] & sets[b]) >= 2 * len(sets[a] | sets[b])}
    assert {(r.left_id, r.right_id) for r in QUERIES["jaccard_pairs_brute"](spark, sf).collect()} == near


def test_growth_rates(spark):
    """Two steps of each kind with known work."""
    row = lambda grows, run, n, k, m, c: (grows, run, n, k, m, c, 2)
    data = [row("items", "exhaustive", 10, 2, 5, 40), row("items", "exhaustive", 100, 20, 5, 4000), row("clusters", "exhaustive", 10, 2, 5, 40), row("clusters", "exhaustive", 10, 8, 5, 160), row("attributes", "shortlist", 10, 2, 5, 40), row("attributes", "shortlist", 10, 2, 20, 40)]
    scaled = spark.createDataFrame(data, "grows string, run string, items long, clusters long, attributes int, comparisons long, iterations int")
    assert {(r.grows, r.run): r.power for r in workloads.growth(scaled).collect()} == {("items", "exhaustive"): 2.0, ("clusters", "exhaustive"): 1.0, ("attributes", "shortlist"): 1.0}


def test_bucket_state_has_all_events(spark, sf):
    assert QUERIES["stream_bucket_state"](spark, sf).select("item_id").distinct().count() == table(spark, sf, "events").count()


def test_shingles_of_all_documents(spark, sf):
    assert QUERIES["shingle_documents"](spark, sf).count() == table(spark, sf, "documents").count()
