"""Distances, hashing and the formulas against worked values."""

from __future__ import annotations

import math

import pytest
from pyspark.sql import functions as F

from bandwagon.functions import distance as D
from bandwagon.functions import hashing as H
from bandwagon.functions import theory


def one(spark, **columns):
    return spark.range(1).select(*(c.alias(n) for n, c in columns.items())).first()


def arr(*xs):
    return F.array(*(F.lit(x).cast("string") for x in xs))


@pytest.mark.parametrize(("left", "right", "distance"), [("abcd", "abcd", 0), ("abcd", "abcx", 1), ("abcd", "wxyz", 4)])
def test_mismatch(spark, left, right, distance):
    assert one(spark, d=D.mismatch(arr(*left), arr(*right))).d == distance


def test_null_matches_null_only(spark):
    r = one(spark, a=D.mismatch(arr(None, "b"), arr(None, "b")), b=D.mismatch(arr(None, "b"), arr("a", "b")))
    assert (r.a, r.b) == (0, 1)


def test_sparse_and_presence_forms(spark):
    r = one(spark, s=D.mismatch_sparse(arr("a=1", "b=2"), arr("a=1", "b=3"), 2), p=D.presence_mismatch(arr("x", "y"), arr("y", "z", "w")))
    assert (r.s, r.p) == (1, 3)


def test_affine_example(spark):
    assert one(spark, h=F.pmod(F.lit(2) * 3 + 1, F.lit(5))).h == 2


def test_signature_by_hand(spark):
    family = H.AffineFamily(3, prime=7)
    rows = spark.createDataFrame([(1, [3, 5, 9])], "item_id long, tokens array<bigint>")
    by_hand = [min((a * x + b) % 7 for x in (3, 5, 2)) for a, b in family.parameters()]
    assert H.signatures(rows, family).first().signature == by_hand
    assert rows.select(family.signature(F.col("tokens"), H.element_type(rows, "tokens")).alias("s")).first().s == by_hand


def test_kernel_equals_expression_with_hostile_items(spark):
    rows = spark.createDataFrame([(1, ["a", None, "b"]), (2, []), (3, None), (4, [None]), (5, ["ünï", "a"])], "item_id long, tokens array<string>")
    family = H.AffineFamily(6)
    kernel = {r.item_id: r.signature for r in H.signatures(rows, family).collect()}
    plain = {r.item_id: r.s for r in rows.select("item_id", family.signature(F.col("tokens"), H.element_type(rows, "tokens")).alias("s")).collect()}
    assert kernel[2] is kernel[3] is kernel[4] is None
    assert kernel[1] == plain[1]
    assert kernel[5] == plain[5]


def test_band_edges(spark):
    sig = F.array(*(F.lit(i).cast("long") for i in range(6)))
    for b, r in ((1, 6), (6, 1), (2, 3)):
        assert len(one(spark, x=H.bands(sig, b, r)).x) == b
    from bandwagon.operators.index import band_rows

    rows = spark.createDataFrame([(1, ["a"])], "item_id long, tokens array<string>")
    with pytest.raises(ValueError, match="hash functions"):
        band_rows(rows, H.AffineFamily(7), 2, 3)


def test_collision_rate_follows_similarity(spark):
    n = 2000
    sig = H.signatures(spark.createDataFrame([(0, list("abcdefgh")), (1, list("efghijkl"))], "item_id long, tokens array<string>"), H.AffineFamily(n))
    a, b = (r.signature for r in sig.orderBy("item_id").collect())
    share, s = sum(x == y for x, y in zip(a, b, strict=True)) / n, 4 / 12
    assert abs(share - s) < 4 * math.sqrt(s * (1 - s) / n) + 0.02


def test_bounds(spark):
    r = one(spark, a=theory.miss_bound_cluster(F.lit(100), F.lit(25), F.lit(1), F.lit(20)), b=theory.miss_bound_cluster(F.lit(100), F.lit(20), F.lit(5), F.lit(20)), c=1 - F.pow(F.lit(0.9), F.lit(50)))
    assert r.a == pytest.approx(0.0805, abs=1e-4)
    assert r.b == pytest.approx(0.9999999987, abs=1e-10)
    assert r.c == pytest.approx(0.9948, abs=1e-4)


def test_grid_has_every_row_and_recomputed_values(spark):
    rows = {(r.bands, r.rows, r.similarity): r for r in theory.probability_grid(spark).collect()}
    assert len(rows) == 22
    assert rows[100, 1, 0.001].pair == pytest.approx(0.0952, abs=1e-4)
    assert rows[100, 1, 0.001].cluster == pytest.approx(0.632, abs=1e-3)
    assert rows[10, 5, 0.5].pair == pytest.approx(0.27, abs=0.005)
    assert rows[800, 5, 0.3].pair == pytest.approx(0.86, abs=0.005)


def test_half_point_lies_above_no_threshold(spark):
    r = one(spark, t=theory.threshold(F.lit(20), F.lit(5)), h=theory.half_point(F.lit(20), F.lit(5)))
    assert one(spark, p=theory.pair_probability(F.lit(r.h), F.lit(20), F.lit(5))).p == pytest.approx(0.5)
    assert one(spark, p=theory.pair_probability(F.lit(r.t), F.lit(20), F.lit(5))).p == pytest.approx(0.642, abs=1e-3)


def test_chooser_meets_its_target(spark):
    r = theory.choose_bands(spark, 0.2, 5, 0.9).first()
    assert r.probability >= 0.9
    assert r.hashes == r.bands * r["rows"]


def test_functions_of_the_64_bit_family_differ(spark):
    rows = spark.createDataFrame([(i, [f"w{i * 7 + j}" for j in range(6)]) for i in range(20)], "item_id long, tokens array<string>")
    signed = H.signatures(rows, H.Xx64Family(30, 5)).collect()
    assert all(len(set(r.signature)) == 30 for r in signed)
    same = spark.createDataFrame([(1, [f"w{j}" for j in range(100)]), (2, [f"w{j}" for j in range(50, 150)])], "item_id long, tokens array<string>")
    a, b = (r.signature for r in H.signatures(same, H.Xx64Family(400, 5)).orderBy("item_id").collect())
    assert abs(sum(x == y for x, y in zip(a, b, strict=True)) / 400 - 1 / 3) < 0.12
