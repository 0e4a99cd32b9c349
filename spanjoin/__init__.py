"""Exact intersection joins between cell sets, written for Spark DataFrames."""
