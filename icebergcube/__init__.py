"""Iceberg cubes on Spark: safe bounds, pruned lattice walks, stores, measures and workloads."""
