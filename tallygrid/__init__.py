"""Mergeable distinct counting for Spark: sketches as state tables, a lattice of them, planners and experiments."""
