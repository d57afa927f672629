"""Density-pull clustering on Spark DataFrames."""
