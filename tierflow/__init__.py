"""Ordered-bucket graph analytics over Spark DataFrames."""
