"""Deferred, compressed group-by aggregation for Spark."""
