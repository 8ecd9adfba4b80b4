"""Lowering of plans to DataFrames, rewrites, and the census."""
