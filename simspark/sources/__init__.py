"""Similarity engines and connectors."""
