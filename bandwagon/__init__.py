"""Shortlist clustering on Spark: hash-indexed candidate clusters for centroid methods."""
