"""Collective page deduplication for periodic state dumps, on Spark DataFrames."""
