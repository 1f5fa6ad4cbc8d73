"""Column functions: canonical ids, hash families, bit tricks."""
