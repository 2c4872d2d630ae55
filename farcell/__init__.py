"""Furthest-owner analytics on Spark: far cells, hulls, page directories and their baselines."""
