"""Operators of the dense-region methods, each a function from DataFrames to a DataFrame."""
