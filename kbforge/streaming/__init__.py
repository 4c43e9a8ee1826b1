"""Structured Streaming twins of the batch methods."""
