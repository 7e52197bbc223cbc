"""Approximate distinct spatio-temporal aggregation on Spark."""
