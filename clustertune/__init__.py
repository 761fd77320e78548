"""Reuse-centric configuration of k-means on Spark: see README.md."""
