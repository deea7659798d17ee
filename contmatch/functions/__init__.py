"""Measures and small functions over matching results."""
