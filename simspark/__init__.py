"""Similarity-query engine for Spark."""
