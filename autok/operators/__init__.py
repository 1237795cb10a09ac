"""Clustering operators."""
