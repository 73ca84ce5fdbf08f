"""Distributed agglomerative clustering of sparse distance graphs on Spark DataFrames."""
