"""Exact quantiles of scores that arrive with the query, on Spark: points packed into counted tiles, three exact methods and their variants."""
