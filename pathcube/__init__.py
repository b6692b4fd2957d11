"""Warehouse of item movements on Spark: paths, flow trees, pattern mining and the path cube."""
