"""Outcome summaries on Spark: short lists of overlapping patterns that explain a 0/1 outcome."""
