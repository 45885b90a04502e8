"""Bag functions, score maps and threshold inversion."""
