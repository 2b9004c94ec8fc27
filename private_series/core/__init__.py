"""Clustering, privacy and accuracy."""
