"""Exact Pareto frontiers over large tables, on Spark DataFrames."""
