"""Exact ranking of whole assignments on Spark: the K cheapest ways to give every object one supplier."""
