"""Distributed centroid clustering on Spark DataFrames."""
