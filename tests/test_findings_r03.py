"""Inputs on which queries were found to fail, to be stopped or to leave out work."""

from __future__ import annotations

from pyspark.sql import functions as F

from bandwagon import catalog

QUERIES = catalog.queries()


def test_jaccard_sets_broadcast_codes(spark, monkeypatch):
    """jaccard_pairs_brute. Sets whose words took 64 bytes each went to the join of postings; halves are rounded as there, empty sets meet nothing."""
    from bandwagon.catalog import method
    from bandwagon.operators import assign

    word = F.concat(F.lit("w"), F.pmod(F.xxhash64("id", "j"), F.lit(40)).cast("string"))
    many = spark.range(300).select(F.col("id").alias("item_id"), F.explode(F.sequence(F.lit(1), (3 + F.col("id") % 20).cast("int"))).alias("j"), F.col("id"))
    some = many.groupBy("item_id").agg(F.sort_array(F.collect_set(word)).alias("tokens"))
    wide = spark.sql("SELECT 1000L AS item_id, transform(sequence(1, 64), i -> concat('x', i)) AS tokens UNION ALL SELECT 1001L, transform(sequence(38, 128), i -> concat('x', i)) UNION ALL SELECT 1002L, CAST(array() AS array<string>) UNION ALL SELECT 1003L, CAST(array() AS array<string>)")
    items = some.unionByName(wide).cache()
    cells = items.agg(F.sum(F.size("tokens"))).first()[0]
    monkeypatch.setattr(assign, "BROADCAST_BYTES", 0)
    want = sorted(map(tuple, method.jaccard_pairs(items).collect()))
    monkeypatch.setattr(assign, "BROADCAST_BYTES", 40 * cells)  # too little for 64 bytes a word
    for kept in (assign.CELLS, 3000):
        monkeypatch.setattr(assign, "CELLS", kept)
        found = method.jaccard_pairs(items)
        assert "MapInArrow" in found._jdf.queryExecution().toString() and sorted(map(tuple, found.collect())) == want
    assert (1000, 1001, 0.210938) in want  # 27 of 128


def test_packed_items_give_the_same_runs(spark, monkeypatch):
    """F3, F5, F6, F9, F1, F4, F7, F8: workloads, growth_rates. Items as bytes and as arrays: rows, keys, modes, passes, also where a kernel has no room."""
    from bandwagon.operators import assign, cells, centroids, index, planted
    from bandwagon.plans import workloads
    from bandwagon.plans.clustering import ExhaustiveClustering, ShortlistClustering
    from bandwagon.plans.problem import Categorical
    from bandwagon.sources.tables import co_located, written

    def rows(df):
        return sorted(map(tuple, df.collect()))

    ids = written(spark.range(0, 400), "ids")
    plain, packed = workloads._made(ids, 12, 60), workloads._made(ids, 12, 60, packed=True)
    assert packed.schema["tokens"].dataType.typeName() == "binary"
    assert rows(cells.unpacked(packed)) == rows(plain)
    signed = Categorical().signatures(plain.select("item_id", "tokens"), 40, 1).select("item_id", index.band_keys(F.col("signature"), 8, 5).alias("keys"))
    assert rows(index.packed_keys(packed, Categorical().hash_family(40, 1), 8, 5)) == rows(signed)
    assert rows(centroids.seed_by_ids(packed, 60)) == rows(centroids.seed_by_ids(plain, 60))
    labels = co_located(plain.select("item_id", (F.col("item_id") % 60).cast("int").alias("cluster_id")), "item_id", "labels")
    assert rows(centroids.packed_modes(packed, labels)) == rows(centroids.modes(plain, labels))
    modes = written(centroids.seed_random(plain, 60), "modes", observe=assign.mode_size(True))
    assert rows(assign.HeldModes.of(modes).renewed(centroids.packed_modes(packed, labels, raw=True)).frame()) == rows(centroids.modes(plain, labels))
    runs = [ExhaustiveClustering(60, modes_0=modes, max_iter=3), ShortlistClustering(60, modes_0=modes, bands=8, rows=1, max_iter=3), ShortlistClustering(60, modes_0=modes, bands=8, rows=1, max_iter=2, update="delta")]
    for run in runs:
        want = run.fit(plain)
        for name, value in (("MANY_MODES", 0), ("BROADCAST_BYTES", 100)):
            with monkeypatch.context() as m:
                m.setattr(assign, name, value)
                got = run.fit(packed)
            assert [t[3:] for t in got.trace] == [t[3:] for t in want.trace]
            assert rows(got.labels) == rows(want.labels) and rows(got.modes) == rows(want.modes)


def test_search_looks_up_all_attributes_at_once(monkeypatch):
    """F8: workload_6. Blocks of few rows, narrow and wide ranges, numbers near the ends of 32 bits, rows that match once or never."""
    import numpy as np

    from bandwagon.operators import assign

    draw = np.random.default_rng(5)
    for low, high, kind in ((0, 300, np.int32), (-(1 << 31), 1 << 31, np.int32), (0, 300, np.int64), (1 << 31, (1 << 31) + 900, np.int64)):
        k, m = 400, 9
        pool = draw.integers(low, high, (k, m))
        modes = np.stack([pool[draw.integers(0, k, k), j] for j in range(m)], 1).astype(kind)
        modes[0] = np.clip(pool.max(0), low, high - 1)
        codes = np.vstack([modes[draw.integers(0, k, 50)], draw.integers(low, high, (50, m)).astype(kind), np.full((2, m), np.iinfo(np.int32).min, kind)])
        mixed = np.where(draw.random(codes.shape) < 0.6, draw.integers(low, high, codes.shape), codes).astype(kind)
        codes = np.vstack([codes, mixed])
        own = draw.integers(0, k, len(codes))
        count = (codes[:, None] == modes[None]).sum(2)
        by = assign._ByValue([assign._by_value(modes[:, j]) for j in range(m)])
        for wanted in (None, own):
            first = count.argmax(1)
            if wanted is not None:
                first = np.where(count[np.arange(len(own)), own] == count.max(1), own, first)
            for rows in (1, 40, 1 << 15):
                monkeypatch.setattr(assign, "PAIR_ROWS", rows)
                found = assign._few_matches(codes, by, k, wanted)
                if found is not None:
                    assert found[0].tolist() == first.tolist() and found[1].tolist() == count.max(1).tolist()
            assert found is not None
