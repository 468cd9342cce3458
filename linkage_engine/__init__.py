"""Exact single-linkage clustering on Spark, and the operators around it."""
