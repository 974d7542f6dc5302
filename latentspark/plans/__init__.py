"""Choices of physical plan, and experiments."""
