"""Clustering with points that may be left out, on Spark DataFrames."""
