"""Similarity search over sequences of multidimensional points, on Spark DataFrames."""
