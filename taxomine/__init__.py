"""Maximal frequent itemsets over a taxonomy, on Spark DataFrames."""
