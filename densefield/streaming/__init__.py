"""Structured Streaming: kept counters and coefficients from a stream of reports."""
