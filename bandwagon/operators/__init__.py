"""Operators on items, buckets, shortlists, centroids and labels."""
