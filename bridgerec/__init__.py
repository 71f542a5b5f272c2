"""Recommendation across domains by similarity paths, on Spark DataFrames."""
