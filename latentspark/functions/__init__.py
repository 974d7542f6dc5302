"""Expressions: counter-based randomness and special functions."""
