"""Sequences that grow, on Structured Streaming."""
