"""Reading the corpus tables, cutting lineage through the shared checkpoint folder, and free column names."""

from __future__ import annotations

from pyspark.sql import DataFrame

from bandwagon.sources.tables import forget, table, written

__all__ = ["forget", "free_name", "table", "written"]


def free_name(df: DataFrame, wanted: str) -> str:
    """A column name that df does not have, so that extra columns never clash."""
    taken = {c.lower() for c in df.columns}
    while wanted.lower() in taken:
        wanted = "_" + wanted
    return wanted
