"""Loops, variants and invariants on planted items."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from bandwagon.functions import hashing as H
from bandwagon.operators import assign, centroids, index, metrics, planted
from bandwagon.plans.clustering import ClusterModel, ExhaustiveClustering, ShortlistClustering
from bandwagon.plans.problem import Categorical, Mixed, Numeric, Presence
from bandwagon.sources.tables import written

K = 40


@pytest.fixture(scope="module")
def items(spark):
    return written(planted.planted_items(spark, 400, 20, K, 500), "items")


@pytest.fixture(scope="module")
def seeds(items):
    return written(centroids.seed_random(items, K), "seeds")


@pytest.fixture(scope="module")
def exhaustive(items, seeds):
    return ExhaustiveClustering(K, modes_0=seeds).fit(items)


@pytest.fixture(scope="module")
def shortlist(items, seeds):
    return ShortlistClustering(K, modes_0=seeds, bands=25, rows=1).fit(items)


def pairs(df):
    return {r.item_id: (r.cluster_id, r.distance) for r in df.collect()}


def test_all_full_searches_agree(items, seeds):
    plain = pairs(assign.assign_cross(items, seeds))
    assert pairs(assign.assign_exhaustive(items, seeds)) == plain
    assert pairs(assign.assign_exhaustive(items, seeds, dense=True)) == plain
    assert pairs(assign.assign_by_postings(items, seeds)) == plain


def test_ties_keep_the_current_cluster(spark):
    items = spark.createDataFrame([(1, ["a", "b"]), (2, ["a", None])], "item_id long, tokens array<string>")
    modes = spark.createDataFrame([(0, ["a", "x"]), (1, ["y", "b"]), (2, ["q", None])], "cluster_id int, mode array<string>")
    labels = spark.createDataFrame([(1, 1), (2, 2)], "item_id long, cluster_id int")
    for f in (assign.assign_cross, assign.assign_exhaustive, assign.assign_by_postings):
        assert pairs(f(items, modes)) == {1: (0, 1), 2: (0, 1)}
        assert pairs(f(items, modes, labels)) == {1: (1, 1), 2: (2, 1)}


def test_mode_ties_and_emptied_clusters(spark):
    items = spark.createDataFrame([(1, ["b"]), (2, ["a"]), (3, ["c"])], "item_id long, tokens array<string>")
    labels = spark.createDataFrame([(1, 0), (2, 0), (3, 0)], "item_id long, cluster_id int")
    old = spark.createDataFrame([(0, ["z"]), (1, ["kept"])], "cluster_id int, mode array<string>")
    got = {r.cluster_id: r["mode"] for r in centroids.kept_when_empty(centroids.modes(items, labels), old).collect()}
    assert got == {0: ["a"], 1: ["kept"]}


def test_modes_are_never_beaten(items, exhaustive):
    assert centroids.beaten_modes(items, exhaustive.labels, centroids.modes(items, exhaustive.labels)).count() == 0


@pytest.mark.parametrize("name", ["exhaustive", "shortlist"])
def test_cost_never_rises_and_items_stay(request, name):
    model = request.getfixturevalue(name)
    costs = [t[6] for t in model.trace]
    assert costs == sorted(costs, reverse=True)
    assert model.labels.count() == 400
    assert model.trace[-1][3] == 0
    assert model.summary().agg(F.sum("size")).first()[0] == 400


def test_purity_is_close_to_the_baseline(items, exhaustive, shortlist):
    a, b = (metrics.purity(m.labels, items).first().purity for m in (exhaustive, shortlist))
    assert abs(a - b) < 0.04
    assert sum(t[4] for t in shortlist.trace[1:]) < 0.5 * sum(t[4] for t in exhaustive.trace[1:])


def test_variants_equal_the_plain_loop(items, seeds, shortlist):
    for options in ({"update": "delta"}, {"update": "full"}, {"spread": True}, {"skip_clean": True}, {"refresh": "blocked", "blocks": 1}):
        got = ShortlistClustering(K, modes_0=seeds, bands=25, rows=1, **options).fit(items)
        assert pairs(got.labels) == pairs(shortlist.labels), options
        assert [t[3] for t in got.trace] == [t[3] for t in shortlist.trace], options


@pytest.mark.parametrize("limits", [{"INDEX_BYTES": 8}, {"BROADCAST_BYTES": 8}])
def test_beyond_the_broadcast_limits_the_joins_give_the_same(items, seeds, shortlist, monkeypatch, limits):
    for name, value in limits.items():
        monkeypatch.setattr(assign, name, value)
    got = ShortlistClustering(K, modes_0=seeds, bands=25, rows=1).fit(items)
    assert pairs(got.labels) == pairs(shortlist.labels)
    assert [t[3:6] for t in got.trace] == [t[3:6] for t in shortlist.trace]


def test_small_slices_of_the_kernel_change_nothing(items, seeds, shortlist, monkeypatch):
    monkeypatch.setattr(assign, "CELLS", 50)
    assert pairs(ShortlistClustering(K, modes_0=seeds, bands=25, rows=1).fit(items).labels) == pairs(shortlist.labels)


def test_planned_settings(items):
    method = ShortlistClustering.planned(items, K, similarity=0.5, max_iter=2)
    assert (method.problem.form, method.k, method.max_iter) == ("match", K, 2)
    assert method.bands * method.rows <= 200
    assert method.fit(items).labels.count() == 400


@pytest.mark.parametrize("mixed", [False, True])
def test_vector_kernel_equals_the_cross_join(spark, mixed, monkeypatch):
    rng = random.Random(4)
    nums = [[round(rng.random(), 1) for _ in range(3)] for _ in range(60)]
    cats = [[rng.choice("ab"), rng.choice(["x", None])] for _ in range(60)]
    kind = "struct<cats:array<string>,nums:array<double>>" if mixed else "array<double>"
    value = lambda i: (cats[i], nums[i]) if mixed else nums[i]
    rows = spark.createDataFrame([(i, value(i)) for i in range(50)], f"item_id long, tokens {kind}")
    modes = spark.createDataFrame([(9 * c, value(50 + c)) for c in range(10)], f"cluster_id int, mode {kind}")
    labels = spark.createDataFrame([(i, 9 * (i % 10)) for i in range(50)], "item_id long, cluster_id int")
    problem = Mixed(gamma=0.5) if mixed else Numeric()
    near = lambda df: {r.item_id: (r.cluster_id, round(r.distance, 9)) for r in df.collect()}
    for own in (None, labels):
        want = near(assign.assign_cross(rows, modes, own, problem.distance))
        assert near(problem.full_search(rows, modes, own)) == want
    monkeypatch.setattr(assign, "BROADCAST_BYTES", 8)
    assert near(problem.full_search(rows, modes, labels)) == want


def test_immediate_equals_a_plain_reference(items, seeds):
    rows, b, r = written(index.band_rows(items, H.AffineFamily(10), 5, 2), "rows"), 5, 2
    model = ShortlistClustering(K, modes_0=seeds, bands=b, rows=r, refresh="immediate", max_iter=1).fit(items)
    data = {x.item_id: x.tokens for x in items.collect()}
    labels = {i: c for i, (c, _) in pairs(assign.assign_exhaustive(items, seeds)).items()}
    frame = items.sparkSession.createDataFrame([(i, c) for i, c in labels.items()], "item_id long, cluster_id int")
    modes = {x.cluster_id: x["mode"] for x in centroids.kept_when_empty(centroids.modes(items, frame), seeds).collect()}
    buckets, of = {}, {}
    for x in rows.collect():
        buckets.setdefault((x.band, x.bucket), set()).add(x.item_id)
        of.setdefault(x.item_id, []).append((x.band, x.bucket))
    for i in sorted(data):
        near = {labels[i]} | {labels[j] for b_ in of[i] for j in buckets[b_]}
        labels[i] = min((sum(p != q for p, q in zip(data[i], modes[c], strict=True)), c != labels[i], c) for c in near)[2]
    assert {i: c for i, (c, _) in pairs(model.labels).items()} == labels


def test_immediate_refuses_large_inputs(spark, monkeypatch):
    from bandwagon.plans import clustering

    monkeypatch.setattr(clustering, "IMMEDIATE_ITEMS", 10)
    rows = planted.planted_items(spark, 20, 5, 2, 10)
    with pytest.raises(ValueError, match="one-by-one"):
        ShortlistClustering(2, bands=2, rows=1, refresh="immediate").fit(rows)


def test_literal_order_stalls(items, seeds):
    model = ShortlistClustering(K, modes_0=seeds, bands=10, rows=1, refresh_after_seed=False).fit(items)
    assert [t[3] for t in model.trace[1:]] == [0]


def test_one_bucket_for_all_equals_the_baseline(spark, items, seeds):
    """With a constant signature every shortlist is the set of live clusters."""

    class Constant(Categorical):
        def signatures(self, rows, n, seed):
            return rows.select("item_id", F.array_repeat(F.lit(1).cast("long"), n).alias("signature"))

    a = ExhaustiveClustering(K, modes_0=seeds, max_iter=1).fit(items)
    b = ShortlistClustering(K, modes_0=seeds, max_iter=1, bands=2, rows=1, problem=Constant()).fit(items)
    live = {c for c, _ in pairs(ExhaustiveClustering(K, modes_0=seeds, max_iter=0).fit(items).labels).values()}
    if len(live) == K:
        assert pairs(a.labels) == pairs(b.labels)
    else:
        assert {c for c, _ in pairs(b.labels).values()} <= live


def test_more_bands_only_add_candidates_and_more_rows_only_split(items, exhaustive):
    labels = exhaustive.labels
    lists = {}
    for b, r in ((5, 1), (10, 1)):
        rows = index.band_rows(items, H.AffineFamily(b * r), b, r)
        lists[b, r] = {x.item_id: set(x.candidates) for x in index.shortlists(rows, index.label_index(rows, labels), labels).collect()}
    assert all(lists[5, 1][i] <= lists[10, 1][i] for i in lists[5, 1])
    assert all(exhaustive_own in lists[5, 1][i] for i, (exhaustive_own, _) in pairs(labels).items())


def test_items_without_tokens_keep_their_cluster(spark):
    items = spark.createDataFrame([(1, ["a", "b"]), (2, ["a", "b"]), (3, [None, None]), (4, ["x", "y"])], "item_id long, tokens array<string>")
    model = ShortlistClustering(2, bands=4, rows=1, seeds="distinct", max_iter=3).fit(items)
    assert model.labels.count() == 4
    assert {r.item_id for r in model.band_rows.select("item_id").distinct().collect()} == {1, 2, 4}


def test_hostile_sizes(spark):
    same = spark.createDataFrame([(i, ["a"]) for i in range(5)], "item_id long, tokens array<string>")
    assert {c for c, _ in pairs(ShortlistClustering(5, bands=2, rows=1).fit(same).labels).values()} == {0}
    assert pairs(ShortlistClustering(1, bands=2, rows=1).fit(same).labels) == {i: (0, 0) for i in range(5)}
    other = spark.createDataFrame([(i, [f"v{i}", f"w{i}"]) for i in range(4)], "item_id long, tokens array<string>")
    assert {d for _, d in pairs(ShortlistClustering(4, bands=2, rows=1).fit(other).labels).values()} == {0}


def test_save_load_transform(spark, items, shortlist, tmp_path):
    path = str(tmp_path / "model")
    shortlist.save(path)
    back = ClusterModel.load(spark, path)
    assert pairs(back.labels) == pairs(shortlist.labels)
    new = planted.planted_items(spark, 450, 20, K, 500).where("item_id >= 400")
    got = pairs(back.transform(new))
    assert len(got) == 50
    full = pairs(assign.assign_exhaustive(new, back.modes))
    assert sum(got[i][1] == full[i][1] for i in got) >= 35
    assert back.explain_shortlist(7).where("neighbour_id = 7").count() == 1


def test_numeric_loop_lowers_the_cost(spark, sf):
    v = spark.read.parquet(f"{sf}/embeddings.parquet").select(F.col("vec_id").alias("item_id"), F.transform("embedding", lambda x: x.cast("double")).alias("tokens"))
    model = ShortlistClustering(10, bands=8, rows=6, max_iter=3, problem=Numeric()).fit(v)
    costs = [t[6] for t in model.trace]
    assert all(b <= a + 1e-9 for a, b in zip(costs, costs[1:], strict=False))


def test_presence_full_search_equals_brute_force(spark):
    rows = [(1, ["a", "b"]), (2, []), (3, ["z"]), (4, ["a", "b", "c", "d"])]
    modes = [(0, ["a"]), (1, ["c", "d", "e"]), (2, [])]
    got = pairs(Presence().full_search(spark.createDataFrame(rows, "item_id long, tokens array<string>"), spark.createDataFrame(modes, "cluster_id int, mode array<string>"), None))
    want = {i: tuple(reversed(min((len(set(t) ^ set(m)), c) for c, m in modes))) for i, t in rows}
    assert got == want


def test_library_minhash_finds_the_same_close_pairs(spark):
    """A cross-check with the MinHash of pyspark.ml (one row a band)."""
    from pyspark.ml.feature import MinHashLSH
    from pyspark.ml.linalg import Vectors

    sets = {0: range(0, 20), 1: range(1, 21), 2: range(50, 70), 3: range(50, 69), 4: range(100, 120)}
    df = spark.createDataFrame([(i, Vectors.sparse(200, sorted(s), [1.0] * len(s))) for i, s in sets.items()], ["id", "v"])
    model = MinHashLSH(inputCol="v", outputCol="h", numHashTables=20, seed=1).fit(df)
    theirs = {(r.a, r.b) for r in model.approxSimilarityJoin(df, df, 0.5).where("datasetA.id < datasetB.id").select(F.col("datasetA.id").alias("a"), F.col("datasetB.id").alias("b")).collect()}
    items = spark.createDataFrame([(i, list(s)) for i, s in sets.items()], "item_id long, tokens array<bigint>")
    ours = {(r.left_id, r.right_id) for r in index.candidate_pairs(index.band_rows(items, H.AffineFamily(20), 20, 1)).collect()}
    assert theirs == {(0, 1), (2, 3)} <= ours
