"""Exact similarity search under Bregman divergences on Spark DataFrames."""
