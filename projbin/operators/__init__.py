"""Operators of the clustering methods over DataFrames."""
