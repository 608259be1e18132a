"""Guaranteed quantile bounds of very large columns, on Spark DataFrames."""
