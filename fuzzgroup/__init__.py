"""Fuzzy grouping and ranking of query results on Spark DataFrames."""
