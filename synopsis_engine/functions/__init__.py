"""Expressions: hashing, windows, metrics."""
