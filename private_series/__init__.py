"""Clustering of large collections of personal time-series under differential privacy, on Spark."""
