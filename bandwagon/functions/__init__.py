"""Column functions: hashing, distances and the probability formulas."""
