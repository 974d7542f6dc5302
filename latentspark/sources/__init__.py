"""Readers of the given tables, corpora derived from them, planted data and writers."""
