"""Clustering of categorical data by information loss, on Spark DataFrames."""
