"""Approximate top-k ranking over score-sorted index lists, on Spark DataFrames."""
