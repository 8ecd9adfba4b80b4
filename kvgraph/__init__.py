"""A graph algebra on key/value pair sets, on Spark DataFrames."""
