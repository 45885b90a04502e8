"""Structured Streaming over scored pairs."""
