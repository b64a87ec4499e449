"""Semisorting for Spark: rows with equal keys side by side, planned from a sample, moved once."""
