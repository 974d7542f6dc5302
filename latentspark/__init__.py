"""Sampling of hidden-variable models on Spark DataFrames."""
