"""Measure algebra, relational layer and early-terminating joins."""
