"""Registered queries with their oracle SQL, one module for each group of the blueprint."""

from __future__ import annotations

import tempfile
import zipfile
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_sent: set[str] = set()


def send_package(spark: SparkSession) -> None:
    """Adds a zip of the package to the application once, for Python workers on other machines."""
    app = spark.sparkContext.applicationId
    if app in _sent:
        return
    root = Path(__file__).resolve().parents[1]
    to = Path(tempfile.mkdtemp(prefix="package-")) / f"{root.name}.zip"
    with zipfile.ZipFile(to, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent).as_posix())
    spark.sparkContext.addPyFile(str(to))
    _sent.add(app)


def _parts() -> list:
    from bandwagon.catalog import extensions, method, relational, streams

    return [method.R, extensions.R, relational.R, streams.R]


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for r in _parts() for k, f in r.queries.items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for r in _parts() for k, s in r.sql.items()}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bandwagon.catalog.extensions import star_clusters

    return star_clusters(spark, sf_dir)
