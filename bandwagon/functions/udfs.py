"""Python functions for SQL: signature, nearest mode, purity, band rows, and SQL-bodied formulas."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from bandwagon.functions.hashing import AffineFamily, affine_minima, md5_int


def signature_udf(n: int, seed: int = 1):
    """sig(tokens): the affine signature, vectorised; equal to the expression form."""
    family = AffineFamily(n, seed)

    @pandas_udf("array<bigint>")
    def sig(tokens: pd.Series) -> pd.Series:
        out = []
        for ts in tokens:
            present = [md5_int(t) % family.prime for t in ts if t is not None] if ts is not None else []
            out.append(affine_minima(np.array(present, np.int64), np.array([0]), family)[0] if present else None)
        return pd.Series(out)

    return sig


def nearest_mode_udf(spark: SparkSession, modes: DataFrame):
    """nearest(tokens): the closest of a few broadcast modes (k x m cells are collected; meant for serving small models)."""
    rows = sorted((r.cluster_id, list(r["mode"])) for r in modes.collect())
    shared = spark.sparkContext.broadcast(rows)

    @pandas_udf("int")
    def nearest(tokens: pd.Series) -> pd.Series:
        return pd.Series([min((sum(x != y for x, y in zip(t, m, strict=True)), c) for c, m in shared.value)[1] for t in tokens])

    return nearest


@pandas_udf(T.DoubleType())
def purity_agg(cluster: pd.Series, truth: pd.Series) -> float:
    """Purity of one group of rows as a grouped aggregate."""
    cells = pd.crosstab(cluster, truth)
    return float(cells.max(axis=1).sum() / max(len(cluster), 1))


@udtf(returnType=T.StructType([T.StructField("band", T.IntegerType()), T.StructField("bucket", T.LongType())]))
class BandRows:
    """band_rows(tokens, b, r): the buckets of one item, for LATERAL in SQL."""

    def eval(self, tokens: list[str], b: int, r: int):
        present = [md5_int(t) % AffineFamily(1).prime for t in tokens or () if t is not None]
        if not present:
            return
        family = AffineFamily(b * r)
        minima = affine_minima(np.array(present, np.int64), np.array([0]), family)[0]
        for k in range(b):
            yield k, md5_int(",".join(map(str, minima[k * r : (k + 1) * r])), 15)


def register(spark: SparkSession) -> None:
    """The SQL surface."""
    spark.udtf.register("band_rows", BandRows)
    spark.udf.register("purity_agg", purity_agg)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pair_prob(s DOUBLE, b INT, r INT) RETURNS DOUBLE RETURN 1 - power(1 - power(s, r), b)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION miss_bound(m INT, b INT, r INT, c INT) RETURNS DOUBLE RETURN power(power(1 - power(1D / (2 * m - 1), r), b), c)")


def block_distances(items: DataFrame, centre: list[float]) -> DataFrame:
    """item_id, distance to one vector, by a mapInPandas block kernel."""

    def blocks(parts):
        c = np.array(centre)
        for pdf in parts:
            m = np.stack(pdf.tokens.to_numpy()) if len(pdf) else np.zeros((0, len(c)))
            yield pd.DataFrame({"item_id": pdf.item_id, "distance": ((m - c) ** 2).sum(1)})

    return items.select("item_id", "tokens").mapInPandas(blocks, "item_id long, distance double")


def vector_column(name: str) -> Column:
    return F.transform(F.col(name), lambda x: x.cast("double"))
