from __future__ import annotations

import pytest


@pytest.fixture(scope="session")
def hostile(spark):
    """Nulls, empty and long texts, ties, repeated rows, and extra columns with clashing names."""
    base = " ".join(f"w{i}" for i in range(120))
    rows = [
        (1, base, "en", "a"), (2, base, "en", "a"), (3, base + " extra", "fr", "b"), (4, None, "en", None), (5, "", None, "b"), (6, "   \n\t ", "de", "b"), (7, "One", "en", "b"), (8, "one", "en", "b"),
        (9, "ÜBER  straße\nÜBER\nÜBER " + "x" * 50_000, "de", "c"), (None, base, "en", "a"), (10, "x y " * 300, "en", "a"), (10, "x y " * 300, "en", "a"), (11, " ".join(f"q{i}" for i in range(60)) + " " + base, "en", "c"), (12, "#*$% <b> & | " * 30, "en", "c"),
    ]
    full = [(i, t, la, s, len(t or ""), "k", 1, "u", "z") for i, t, la, s in rows]
    return spark.createDataFrame(full, "doc_id long, text string, lang string, source string, n_chars long, __key string, id int, rep string, component_id string")


@pytest.fixture(scope="session")
def documents(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")
