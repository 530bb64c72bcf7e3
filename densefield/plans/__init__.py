"""Whole queries put together from operators, and the paper's experiments on the given tables."""
