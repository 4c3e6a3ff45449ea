"""Structured Streaming twins of the chained program."""
