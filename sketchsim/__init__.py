"""Similarity search over bit sketches, built on Spark DataFrames."""
