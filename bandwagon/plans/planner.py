"""Physical choices from statistics: search form, bands, modes broadcast or joined."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bandwagon.functions import theory
from bandwagon.operators.assign import BROADCAST_BYTES


@dataclass(frozen=True)
class Choice:
    form: str
    bands: int
    rows: int
    salts: int
    expected_cluster_probability: float


def choose(items: DataFrame, k: int, similarity: float = 0.3, members: int = 10, target: float = 0.95, max_hashes: int = 200) -> Choice:
    """Settings for items (item_id, tokens) and k clusters.

    The kernel needs the modes in memory (k x width x 8 bytes); beyond that the postings join is used.  Bands are the
    cheapest that find a cluster of ``members`` items of this similarity with the target probability.  Index keys are
    salted if one token stands in more than a tenth of the items, since with one row a band its bucket is as large.
    """
    s = items.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("tokens")).alias("width")).first()
    top = items.select(F.explode("tokens").alias("t")).where("t is not null").groupBy("t").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("n")).first().n or 0
    b = theory.choose_bands(items.sparkSession, similarity, members, target, max_hashes).first()
    form = "match" if k * (s.width or 0) * 8 <= BROADCAST_BYTES else "postings"
    share = top / s.n if s.n else 0.0
    return Choice(form, b.bands, b["rows"], 16 if share > 0.1 and b["rows"] == 1 else 1, b.probability)
