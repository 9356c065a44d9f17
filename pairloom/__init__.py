"""Closest pairs in large, changing point sets, on Spark DataFrames."""
